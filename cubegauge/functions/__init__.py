"""Column expressions: portable and fast key hashes, bitmap arithmetic."""
