"""Provenance of runs that edit nested data, on Spark DataFrames."""
