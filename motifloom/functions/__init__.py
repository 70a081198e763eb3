"""Column functions: bit sequences and pattern containment."""
