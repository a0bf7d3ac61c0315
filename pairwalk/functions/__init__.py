"""Column functions, UDFs and table functions around the methods."""
