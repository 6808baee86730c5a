"""Distances, bounds, space-filling keys and the SQL functions made of them."""
