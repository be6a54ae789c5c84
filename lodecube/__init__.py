"""Star-schema analytics and association mining on Spark DataFrames."""
