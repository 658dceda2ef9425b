"""Queries over the given tables, and the same in SQL for the reference engine."""
