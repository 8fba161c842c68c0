"""Readers, adapters of tables to sequences, generated sequences, and the answer store."""
