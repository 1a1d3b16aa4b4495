"""Exact, progressive line charts over very large series, on Spark."""
