"""Column functions of baskets: distance, conflict, Gray keys."""
