"""Positions of matrix elements: canonical orders, space-filling curves, tiles and padding."""
