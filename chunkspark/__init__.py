"""Sub-file deduplication of primary data on Spark DataFrames."""
