"""Column functions: hashes, tokens, SQL functions."""
