"""cellbound: exact nearest-neighbour search for complex similarity queries on Spark DataFrames."""
