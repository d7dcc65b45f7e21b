"""Column expressions and the block kernel."""
