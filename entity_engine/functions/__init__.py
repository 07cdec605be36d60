"""Column functions: words, hashes, similarities."""
