"""Mining of recurring structure in semi-structured objects, on Spark DataFrames."""
