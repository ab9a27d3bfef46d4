"""Bounded-path pattern matching over attributed graphs, on Spark DataFrames."""
