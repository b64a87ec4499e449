"""Column functions: key hashes and size bounds."""
