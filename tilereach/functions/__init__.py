"""Column functions: tile addresses and transfer times."""
