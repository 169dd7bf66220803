"""Questions to itemsets (itemset TEXT, k, support), and estimates for planning."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from star_itemsets.schema import StarSchema


def containing(itemsets: DataFrame, *items: str) -> DataFrame:
    """The sets that hold all of the items (``attr=value``)."""
    held = F.split("itemset", "&")
    return itemsets.where(F.size(F.array_except(F.array(*map(F.lit, items)), held)) == 0) if items else itemsets


def excluding(itemsets: DataFrame, *items: str) -> DataFrame:
    """The sets that hold none of the items."""
    return itemsets.where(~F.arrays_overlap(F.split("itemset", "&"), F.array(*map(F.lit, items)))) if items else itemsets


def support_share(itemsets: DataFrame) -> DataFrame:
    """With ``level_share``, ``running`` support by size from the most frequent down, and ``above``, the next higher support (0 for the highest)."""
    order = Window.partitionBy("k").orderBy(F.desc("support"), "itemset")
    return itemsets.withColumns(
        {
            "level_share": F.col("support") / F.sum("support").over(Window.partitionBy("k")),
            "running": F.sum("support").over(order.rowsBetween(Window.unboundedPreceding, 0)),
            "above": F.coalesce(F.lag("support").over(order), F.lit(0)),
        }
    )


def estimated_sizes(star: StarSchema, error: float = 0.02) -> DataFrame:
    """(dimension, tids): about how many keys of each dimension the fact uses, from sketches in one pass; for binding orders."""
    counts = [F.approx_count_distinct(F.expr(star.links[d.name]), error).alias(d.name) for d in star.dimensions]
    names = ", ".join(f"'{d.name}', `{d.name}`" for d in star.dimensions)
    return star.fact.agg(*counts).selectExpr(f"stack({len(star.dimensions)}, {names}) AS (dimension, tids)")
