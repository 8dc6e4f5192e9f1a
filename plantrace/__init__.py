"""plantrace: optimizer-trace analytics on Spark DataFrames."""
