"""Mergeable quantile sketches."""
