"""Private nearest-neighbour analytics on Spark DataFrames."""
