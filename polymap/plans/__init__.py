"""Query trees, grouping of mappings, rewriting, and plan search: metadata only, no data."""
