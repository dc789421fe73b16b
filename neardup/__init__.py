"""Near-duplicate filtering by resemblance on Spark DataFrames."""
