"""The fact table condensed: distinct key combinations with counters, in place of a prefix tree.

Level n of the tree is the sum of counters by the first n keys; the children of a node are the rows with its prefix; its
foreign keys into another dimension are a sum of counters by both keys.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.schema import StarSchema


def keyed_fact(star: StarSchema) -> DataFrame:
    """Keys as key_0, key_1, ... and fact attributes; all that is ever read of the fact."""
    return star.fact.select(*[F.expr(star.links[d.name]).alias(f"key_{i}") for i, d in enumerate(star.dimensions)], *[F.expr(a.sql).alias(a.name) for a in star.fact_attributes])


def reduced_fact(star: StarSchema) -> DataFrame:
    """Rows of ``keyed_fact`` that every dimension knows.

    A row that points nowhere is in no join result, so it must vanish before anything is counted.
    """
    kept = keyed_fact(star)
    for i, d in enumerate(star.dimensions):
        known = d.frame.select(F.col(d.tid).alias(f"key_{i}"))
        kept = kept.join(known, f"key_{i}", "left_semi")
    if star.dangling == "error" and not dangling_report(star).isEmpty():
        raise ValueError("fact rows point nowhere")
    return kept


def dangling_report(star: StarSchema) -> DataFrame:
    """(dimension, tid, rows) of keys without a row in their dimension."""
    out = None
    for d in star.dimensions:
        keys = star.fact.select(F.expr(star.links[d.name]).alias("tid"))
        lost = keys.join(d.frame.select(F.col(d.tid).alias("tid")), "tid", "left_anti").groupBy("tid").count()
        rows = lost.select(F.lit(d.name).alias("dimension"), F.col("tid").cast("string").alias("tid"), F.col("count").alias("rows"))
        out = rows if out is None else out.unionByName(rows)
    return out


def tid_counts(fact: DataFrame, keys: list[str]) -> DataFrame:
    """(dimension, tid, cnt) for all keys in one pass over the rows, by grouping sets."""
    sets = fact.groupingSets([[k] for k in keys], *keys).agg(F.count("*").alias("cnt"), F.grouping_id().alias("g"))
    out = None
    for i, k in enumerate(keys):
        rows = sets.where(F.col("g") == (1 << len(keys)) - 1 - (1 << (len(keys) - 1 - i))).select(F.lit(k).alias("dimension"), F.col(k).alias("tid"), "cnt")
        out = rows if out is None else out.unionByName(rows)
    return out


def compact_fact(fact: DataFrame, order: list[str], cnt: str | None = None) -> DataFrame:
    """Distinct combinations of the keys with their number of rows. One aggregate, with partial sums before the shuffle."""
    return fact.groupBy(*order).agg((F.sum(cnt) if cnt else F.count("*")).alias("cnt"))


def foreign_keys(compact: DataFrame, a: str, b: str) -> DataFrame:
    """(a, b, cnt): for every key of one dimension its tid-list in another."""
    return compact.groupBy(a, b).agg(F.sum("cnt").alias("cnt"))


def children(compact: DataFrame, prefix: dict[str, object], level: str) -> DataFrame:
    """(tid, cnt) of the children of a node that a path of keys leads to."""
    rows = compact
    for k, v in prefix.items():
        rows = rows.where(F.col(k) == v)
    return rows.groupBy(F.col(level).alias("tid")).agg(F.sum("cnt").alias("cnt"))


def tree_profile(compact: DataFrame, order: list[str]) -> DataFrame:
    """(level, nodes, cnt): number of tree nodes on each level and the sum of their counters (always all rows)."""
    nodes = compact.rollup(*order).agg(F.sum("cnt").alias("cnt"), F.grouping_id().alias("g"))
    level = F.lit(len(order)) - F.bit_count(F.col("g"))
    return nodes.where(level > 0).groupBy(level.cast("int").alias("level")).agg(F.count("*").alias("nodes"), F.sum("cnt").alias("cnt"))
