"""Sparse and hypersparse matrix products over semirings on Spark DataFrames."""
