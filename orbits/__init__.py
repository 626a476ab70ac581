"""Summary and navigation queries over deterministic transition functions, on Spark DataFrames."""
