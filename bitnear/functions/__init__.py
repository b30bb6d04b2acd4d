"""Column expressions over binary codes."""
