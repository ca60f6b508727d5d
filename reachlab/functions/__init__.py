"""DataFrame operators and scalar functions around the closure algorithms."""
