"""Answers over streams."""
