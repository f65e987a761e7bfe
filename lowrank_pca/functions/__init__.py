"""Scalar, aggregate and table functions for SQL."""
