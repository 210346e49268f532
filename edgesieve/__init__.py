"""Shrink-then-solve graph analytics on Spark DataFrames."""
