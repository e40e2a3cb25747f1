"""Queries on a target schema over data in another, through uncertain schema mappings, on Spark."""
