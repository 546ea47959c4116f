"""Column expressions: geometry, costs, portable hashes."""
