"""Numeric and time columns as categories."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def bin_numeric(col: Column, edges: list[float] | None = None, width: float | None = None) -> Column:
    """Number of the range of ``col``: between ascending edges, or of equal width. Null stays null."""
    if (edges is None) == (width is None):
        raise ValueError("give edges or a width")
    if width is not None:
        return F.floor(col / width).cast("int")
    if sorted(edges) != list(edges):
        raise ValueError("edges must ascend")
    at = sum((F.when(col >= e, 1).otherwise(0) for e in edges), F.lit(0))
    return F.when(col.isNotNull(), at).cast("int")


def quantile_edges(df: DataFrame, col: str, buckets: int, error: float = 0.001) -> list[float]:
    """Inner edges of ranges that hold about as many rows each; one pass, a sketch in memory."""
    return sorted(set(df.approxQuantile(col, [i / buckets for i in range(1, buckets)], error)))


def bin_time(col: Column, unit: str) -> Column:
    """``year``, ``month``, ``hour``, ``dow`` (Sunday is 0) or ``date``."""
    made = {"year": F.year, "month": F.month, "hour": F.hour, "dow": lambda c: F.dayofweek(c) - 1, "date": lambda c: F.to_date(c).cast("string")}
    return made[unit](col)


def json_attr(col: Column, path: str, kind: str = "int") -> Column:
    return F.get_json_object(col, path).cast(kind)


def tokens(col: Column, least: int = 3) -> Column:
    """Distinct lower-case words of at least ``least`` characters, as a multi-valued attribute."""
    return F.array_distinct(F.filter(F.split(F.lower(col), r"[^\p{L}\p{N}]+"), lambda w: F.length(w) >= least))
