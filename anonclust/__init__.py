"""Publication of personal records by clustering, on Spark DataFrames."""
