"""Ways to evaluate a neighbourhood expression."""
