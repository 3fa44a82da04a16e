"""Exact multi-pattern byte matching on Spark."""
