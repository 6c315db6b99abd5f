"""Search over databases of high-dimensional categorical time series, on Spark."""
