"""Experiment workloads and the catalogue of queries."""
