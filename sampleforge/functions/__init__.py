"""Column functions: row hashes, populations, skewed values."""
