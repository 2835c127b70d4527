"""Relational operators: text, transform, bitvectors, indexes."""
