"""Quantiles over archived history plus the live stream, on Spark."""
