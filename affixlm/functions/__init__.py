"""SQL functions, UDFs and table functions."""
