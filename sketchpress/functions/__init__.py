"""Column expressions: keys and hashes."""
