"""Column expressions: hashing, features, packed matrices."""
