"""A k-nearest-neighbour graph kept up to date on Spark: search, insertion, removal, partitioning, measures."""
