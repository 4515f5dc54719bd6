"""Group keyword range queries over weighted networks, on Spark DataFrames."""
