"""Streams of cells: event-time windows, a stencil over arriving cells, and chunk files fed by micro-batches."""
