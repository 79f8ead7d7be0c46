"""Column expressions and functions for SQL users."""
