"""Column expressions of the address algebra and the function surface for SQL."""
