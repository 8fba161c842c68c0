"""Uniqueness queries over sequences, on Spark."""
