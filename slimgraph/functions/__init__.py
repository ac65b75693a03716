"""Column functions and SQL-callable pattern functions."""
