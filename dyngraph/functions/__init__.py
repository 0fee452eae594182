"""SQL functions, table functions and views."""
