"""Connected components by alternating star contraction, on DataFrames of any size.

Each round hooks the larger neighbours of a vertex, then its smaller ones, onto the least vertex in sight; the edges
end as one star for each component, whose centre is its least vertex. Rounds are staged in the shared folder; the
driver sees a count and a checksum of the edges only. Minima are partially aggregated and the join that gives them
to the edges can be split by adaptive execution, so a vertex with a third of all edges is no single task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.llm.common import stage

MAX_ROUNDS = 60


def _hooked(pairs: DataFrame, least: DataFrame) -> DataFrame:
    return pairs.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return _hooked(both.where("v > u"), least)


def _small_star(edges: DataFrame) -> DataFrame:
    """Edges come with u > v."""
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    return _hooked(edges, least).unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(vertex, component) for every vertex of the edges (columns u, v); the component is its least vertex.

    Nulls and loops are ignored; an empty table gives an empty one.
    """
    now = stage(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    seen = None
    for _ in range(MAX_ROUNDS):
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if not mark[0] or mark == seen:
            break
        seen = mark
        now = stage(_small_star(_large_star(now)), "edges")
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("vertex"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("vertex"), F.col("v").alias("component")).distinct())
