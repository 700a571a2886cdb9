"""Exact k-nearest-neighbour search by road distance on Spark DataFrames."""
