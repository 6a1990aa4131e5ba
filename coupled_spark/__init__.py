"""Coupled matrix-tensor factorization and its relational surface on Spark DataFrames."""
