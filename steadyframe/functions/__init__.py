"""Column-level and array-level building blocks."""
