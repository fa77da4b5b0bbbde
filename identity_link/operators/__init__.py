"""Operators: graphs, candidates, features, ranking, confidence, relational helpers."""
