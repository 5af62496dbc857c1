"""Column expressions: discretisation, distances."""
