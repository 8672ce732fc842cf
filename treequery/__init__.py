"""Tree queries with value comparisons, written for Spark DataFrames."""
