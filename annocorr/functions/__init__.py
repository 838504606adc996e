"""Column functions: items, bands, measures."""
