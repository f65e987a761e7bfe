"""Accuracy, likelihood, bytes, memory and cost."""
