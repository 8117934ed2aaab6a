"""Column functions, UDFs, table functions and the SQL surface."""
