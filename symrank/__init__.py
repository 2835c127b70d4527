"""Compressed rank structures and pattern counting on Spark."""
