"""Relational operators from tables to matrices and back."""
