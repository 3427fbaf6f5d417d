"""Merge schedules and cost models, without Spark."""
