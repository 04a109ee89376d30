"""Complete multidimensional aggregation by position, on Spark."""
