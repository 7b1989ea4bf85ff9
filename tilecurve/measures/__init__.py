"""Costs, locality, accuracy and times."""
