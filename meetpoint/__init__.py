"""Sum-of-distances neighbour queries on Spark: the k points with the least total distance to a group of query points."""
