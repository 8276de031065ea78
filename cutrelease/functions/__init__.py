"""Column expressions, and their SQL registration."""
