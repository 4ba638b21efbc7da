"""Registered queries of the co-clustering engine and their DuckDB equivalents."""

from skeletoncc.catalogue.queries import ORACLES, QUERIES, flagship

__all__ = ["ORACLES", "QUERIES", "flagship"]
