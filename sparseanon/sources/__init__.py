"""Where baskets come from: the given tables, text lines, literals."""
