"""Column expressions, table functions and aggregate functions."""
