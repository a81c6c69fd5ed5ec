"""Column expressions: q-grams, hashes, bit words."""
