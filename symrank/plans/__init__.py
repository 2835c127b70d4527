"""Index specifications, experiments and registered queries."""
