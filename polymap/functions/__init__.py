"""Measures over mapping sets and answers."""
