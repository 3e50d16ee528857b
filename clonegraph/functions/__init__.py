"""Column-level functions: tokens, normal forms, features, hashing."""
