"""Matrices as DataFrames: layouts, ingestion, products, norms."""
