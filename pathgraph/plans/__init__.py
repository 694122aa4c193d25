"""Evaluators: how patterns and programs become DataFrame plans."""
