"""Approximate subsequence search over very large collections of numeric series, Spark first."""
