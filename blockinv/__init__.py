"""Dense block linear algebra on Spark DataFrames."""
