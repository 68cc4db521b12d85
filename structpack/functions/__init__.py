"""Column expressions: presence vectors, definition levels, run-length coding and impurity aggregates."""
