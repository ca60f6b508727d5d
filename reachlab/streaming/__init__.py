"""Closures that follow a stream of arcs."""
