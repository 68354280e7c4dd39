"""Column expressions, SQL functions and theory."""
