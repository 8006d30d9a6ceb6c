"""Edge-access-aware graph analytics on Spark DataFrames."""
