"""Readers, fixtures and the warehouse of sorted partitions."""
