"""Operators on arrays and on the tables around them."""
