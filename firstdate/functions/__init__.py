"""Arrow functions, table functions and SQL functions."""
