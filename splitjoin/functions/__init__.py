"""Column functions: portable hashing and user-defined forms of it."""
