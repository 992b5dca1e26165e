"""Loss-tolerant queries over many private stores, planned and run as Spark DataFrames."""
