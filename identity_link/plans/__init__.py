"""Measures, experiments, the one-call pipeline, the queries and their SQL."""
