"""Plans for sequences that are too long for one task."""
