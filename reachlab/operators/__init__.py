"""Closure algorithms and path problems."""
