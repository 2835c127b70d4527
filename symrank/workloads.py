"""Registered queries of the index methods."""

from symrank.plans.extra_queries import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
