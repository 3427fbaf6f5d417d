"""Numbers, error budgets and measures: pure functions."""
