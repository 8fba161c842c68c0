"""Kernels on arrays of symbols: no Spark in here."""
