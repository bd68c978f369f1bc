"""Column functions: hashes, words, sets."""
