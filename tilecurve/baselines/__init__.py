"""Products without the recursive layouts, or without padding."""
