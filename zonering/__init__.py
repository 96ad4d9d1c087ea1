"""Region-partitioned spatial analytics on Spark DataFrames."""
