"""Left-discord analytics on Spark DataFrames."""
