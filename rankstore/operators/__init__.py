"""Relational building blocks and the quantile methods themselves."""
