"""Low-rank and column-selection analytics on Spark DataFrames."""
