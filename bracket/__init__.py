"""Bracketed range aggregation over multidimensional cubes, on Spark DataFrames."""
