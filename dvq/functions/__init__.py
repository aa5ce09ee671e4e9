"""Column functions: level hashes, parameter rules, error measures."""
