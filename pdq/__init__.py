"""Consistency assessment of relational tables by partial dependencies, on Spark DataFrames."""
