"""Relational operators around the methods, as queries (spark, sf_dir) -> DataFrame, each with its SQL."""

from walkpush.operators import aggregates, joins, scans, windows
from walkpush.operators.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "aggregates", "joins", "scans", "windows"]
