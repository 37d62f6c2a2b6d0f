"""Column expressions: kernels, portable hashing, text statistics, scaling."""
