"""Graphs, readers and writers."""
