"""Column expressions: hashing to numbers, vectors, count polynomials."""
