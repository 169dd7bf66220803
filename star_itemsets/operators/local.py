"""Frequent itemsets of one dimension, weighted by how often its transactions occur in the fact table.

Frames: classes (key, items, weight) -> members (itemset, key), which says in what classes (or transactions) a frequent set
is held, and sets (itemset, support).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.functions.itemsets import last, prefix, subsets
from star_itemsets.sources.staging import stage

CUBE_ITEMS = 6


def mine_local(classes: DataFrame, minsup: int, max_len: int | None = None, method: str = "auto", alike: list[int] | None = None) -> tuple[DataFrame, DataFrame]:
    """(sets, members). ``cube`` counts all subsets of each class at once, ``vertical`` grows sets by intersecting
    lists of two sets that differ in one item, ``levelwise`` tests generated candidates by containment.
    ``auto``: cube for classes of at most CUBE_ITEMS items. ``alike``: see ``generate_candidates``.
    """
    if method == "auto":
        widest = classes.agg(F.max(F.size("items"))).first()[0] or 0
        method = "cube" if widest <= CUBE_ITEMS else "vertical"
    if method == "levelwise":
        return _levelwise(classes, minsup, max_len, alike)
    return {"cube": _cube, "vertical": _vertical}[method](classes, minsup, max_len)


def _frequent(members: DataFrame, minsup: int) -> DataFrame:
    return members.groupBy("itemset").agg(F.sum("weight").alias("support")).where(F.col("support") >= minsup)


def _cube(classes: DataFrame, minsup: int, max_len: int | None) -> tuple[DataFrame, DataFrame]:
    all_ = classes.select("key", "weight", F.explode(subsets(F.col("items"), max_len)).alias("itemset"))
    sets = stage(_frequent(all_, minsup), "sets")
    return sets, all_.select("itemset", "key").join(sets.select("itemset"), "itemset", "left_semi")


def _vertical(classes: DataFrame, minsup: int, max_len: int | None) -> tuple[DataFrame, DataFrame]:
    level = classes.select(F.explode("items").alias("i"), "key", "weight").select(F.array("i").alias("itemset"), "key", "weight")
    sets, members, size = [], [], 1
    while True:
        found = stage(_frequent(level, minsup), "level")
        if found.isEmpty():
            break
        level = stage(level.join(found.select("itemset"), "itemset", "left_semi"), "lists")
        sets.append(found)
        members.append(level.select("itemset", "key"))
        if max_len == size:
            break
        a = level.select("key", "weight", prefix(F.col("itemset")).alias("p"), last(F.col("itemset")).alias("x"))
        b = level.select("key", prefix(F.col("itemset")).alias("p"), last(F.col("itemset")).alias("y"))
        level = a.join(b, ["key", "p"]).where("x < y").select(F.concat("p", F.array("x", "y")).alias("itemset"), "key", "weight")
        size += 1
    return _union(sets, "itemset array<int>, support bigint", classes), _union(members, None, classes)


def _levelwise(classes: DataFrame, minsup: int, max_len: int | None, alike: list[int] | None) -> tuple[DataFrame, DataFrame]:
    """A class holds a candidate if it holds the two sets that the candidate was merged from; so no class lists its subsets."""
    from star_itemsets.operators.binding import generate_candidates

    held = classes.select(F.explode("items").alias("i"), "key", "weight").select(F.array("i").alias("itemset"), "key", "weight")
    sets, members, size = [], [], 1
    while True:
        found = stage(_frequent(held, minsup), "level")
        if found.isEmpty():
            break
        held = stage(held.join(found.select("itemset"), "itemset", "left_semi"), "held")
        sets.append(found)
        members.append(held.select("itemset", "key"))
        if max_len == size:
            break
        size += 1
        made = generate_candidates(found.select("itemset"), alike=alike)
        but_last, but_one = prefix(F.col("made")), F.concat(F.slice("made", 1, F.size("made") - 2), F.array(last(F.col("made"))))
        made = made.select(F.col("itemset").alias("made")).select("made", but_last.alias("itemset"), but_one.alias("other"))
        half = held.join(made, "itemset").select("key", "weight", "made", "other")
        held = half.join(held.select("key", F.col("itemset").alias("other")), ["key", "other"]).select(F.col("made").alias("itemset"), "key", "weight")
    return _union(sets, "itemset array<int>, support bigint", classes), _union(members, None, classes)


def _union(frames: list[DataFrame], schema: str | None, classes: DataFrame) -> DataFrame:
    if not frames:
        return classes.sparkSession.createDataFrame([], schema) if schema else classes.select(F.array().cast("array<int>").alias("itemset"), "key").limit(0)
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out
