"""Column functions and SQL table functions."""
