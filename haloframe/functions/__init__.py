"""Scalar and table functions for cells."""
