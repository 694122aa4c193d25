"""Baselines, path operators, graph algorithms and measures."""
