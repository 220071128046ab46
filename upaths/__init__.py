"""Path queries on graphs with uncertain, correlated edge weights, on Spark."""
