"""Column expressions: keys, hashes, tokens."""
