"""Sparse-tensor CP decomposition on Spark DataFrames."""
