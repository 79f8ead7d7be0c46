"""Approximate membership over sets of multi-attribute tuples, on Spark DataFrames."""
