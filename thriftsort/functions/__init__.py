"""Column functions: keys, digits, hashes."""
