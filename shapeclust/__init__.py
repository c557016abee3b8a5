"""Shape clustering of time series on Spark."""
