"""SQL-defined functions and table functions."""
