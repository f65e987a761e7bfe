"""Streams of rows: features, scores, running moments."""
