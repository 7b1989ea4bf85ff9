"""Matrices from the given tables, experiments, and the registered queries."""
