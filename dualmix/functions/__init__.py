"""Column functions: intervals, vectors, user-defined functions."""
