"""Roll-up views for very large timestamped event data, on Spark DataFrames."""
