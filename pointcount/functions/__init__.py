"""Column-level functions: hashing and association scores."""
