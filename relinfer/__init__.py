"""Neural-network inference as a join-like operator on Spark DataFrames."""
