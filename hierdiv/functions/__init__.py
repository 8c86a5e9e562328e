"""Column functions, UDFs and SQL functions."""
