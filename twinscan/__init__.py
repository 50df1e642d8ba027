"""Exact keyword search over deduplicated data, on Spark DataFrames."""
