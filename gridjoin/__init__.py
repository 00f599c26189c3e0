"""Exact theta joins of two growing relations on an adaptive grid, and the operators around them, on PySpark."""
