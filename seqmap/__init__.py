"""Approximate subsequence mapping on Spark: variable-length signatures over a fixed-gram index."""
