"""Exact and approximate similarity search over very many time series, on Spark."""
