"""Joins and redistribution planned against a network tree, on Spark DataFrames."""
