"""Operators on DataFrames of sequences (seq_id, text or syms)."""
