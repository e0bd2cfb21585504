"""Column functions: portable hashing, Bloom filter arithmetic, text."""
