"""Nonnegative factorization of large sparse matrices on Spark DataFrames."""
