"""Evaluators: what turns rewritten queries into DataFrames of answers."""
