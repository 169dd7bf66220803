"""Helpers shared by the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from star_itemsets.sources.staging import bound_batches, stage, stage_root

__all__ = ["HAS_WORD", "bound_batches", "fresh", "let", "lower_ascii", "sized", "stage", "stage_root", "table", "word_count", "words_of"]

#: White space that parts words: blank and the characters 9 to 13.
SPACE = r"\x20\x09-\x0D"
WORD_GAP = f"[{SPACE}]+"
HAS_WORD = f"[^{SPACE}]"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluate ``value`` once per row and use it in ``body``.

    A plain reference may be inlined by the optimizer into a lambda, which would
    evaluate it for each element.
    """
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    """The words of a text as an array; null has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), WORD_GAP), lambda w: w != "")


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(f"{HAS_WORD}+")), F.lit(0)).cast("long")


def lower_ascii(col: Column) -> Column:
    return F.translate(col, UPPER, LOWER)


def sized(staged: DataFrame, row_bytes: int, limit: int = 16 << 20) -> DataFrame:
    """A staged side of a join: to be broadcast if its counted rows are few, else left to a shuffle. A hash table takes two to four
    times the bytes."""
    return F.broadcast(staged) if staged.count() * row_bytes <= limit else staged


def fresh(df: DataFrame, *names: str) -> list[str]:
    """For each name one that no column of ``df`` has, whatever its case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for n in names:
        while n.lower() in taken:
            n = f"_{n}"
        taken.add(n.lower())
        out.append(n)
    return out
