"""Column functions: names, hashes, estimates."""
