"""Sliding-window graph ranking on Spark DataFrames."""
