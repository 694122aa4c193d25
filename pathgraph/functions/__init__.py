"""Column functions on paths, and iteration helpers."""
