"""Transitive closure and path problems over large graphs, written for PySpark DataFrames."""
