"""Log-derived graph-query benchmarking on Spark DataFrames."""
