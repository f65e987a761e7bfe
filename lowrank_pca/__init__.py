"""Principal-component analysis of large, mostly sparse matrices on Spark DataFrames."""
