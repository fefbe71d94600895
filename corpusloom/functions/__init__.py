"""Column expressions: keyed uniforms, portable hashes, word normalisers, vectors."""
