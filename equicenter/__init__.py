"""Group-fair center-based clustering on Spark DataFrames."""
