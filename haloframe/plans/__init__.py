"""Chunk shapes and what they cost, computed on the driver."""
