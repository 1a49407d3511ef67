"""Column functions: locational codes, lattices, thresholds."""
