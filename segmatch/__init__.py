"""Search for variable-length segment patterns in time series, on Spark."""
