"""Block-structured graph analytics on Spark DataFrames."""
