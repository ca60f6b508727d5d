"""Blocking, costs, simulators and experiments."""
