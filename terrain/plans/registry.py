"""Queries by name, each with the SQL that it is compared with (None: rows only)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Added before rounding on both sides: exact ties then round alike in both engines.
NUDGE = "1e-9"
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def add(name: str, run: Callable[[SparkSession, str], DataFrame], oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle:
        ORACLES[name] = oracle.replace("round(", f"round({NUDGE} + ")


def rounded(c: str | Column, n: int = 4) -> Column:
    """Rounded, without a negative zero."""
    return F.round(F.lit(float(NUDGE)) + (F.col(c) if isinstance(c, str) else c), n) + F.lit(0.0)
