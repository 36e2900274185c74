"""Column functions: addresses, HTML text, hashes, word subsequences."""
