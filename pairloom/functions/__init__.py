"""Column expressions: metrics and cube geometry."""
