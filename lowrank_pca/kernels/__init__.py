"""Vectorised passes over Arrow batches."""
