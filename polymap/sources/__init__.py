"""Source relations, target schemas and mapping sets."""
