"""Loss-tolerant hierarchical aggregation on Spark DataFrames."""
