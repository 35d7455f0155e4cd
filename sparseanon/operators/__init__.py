"""Orders, grouping, publication and measures."""
