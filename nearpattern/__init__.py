"""Graph patterns with nearest-neighbour clauses, on Spark DataFrames."""
