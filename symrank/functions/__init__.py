"""Column expressions, size formulas and registered functions."""
