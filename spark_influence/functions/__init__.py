"""Column functions: reproducible coins."""
