"""Coherent-block mining on Spark DataFrames."""
