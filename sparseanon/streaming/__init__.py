"""Baskets from event streams."""
