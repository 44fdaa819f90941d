"""Column functions: hashing, bit vectors, models, and their SQL names."""
