"""Association rules and maximal sets from frequent itemsets (itemset ARRAY<INT>, support)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.functions.itemsets import drop_one, subsets
from star_itemsets.operators.items import Dictionary


def association_rules(sets: DataFrame, min_conf: float, max_consequent: int | None = None) -> DataFrame:
    """(x, y, support, confidence, lift_base) for all X => Y with X and Y non-empty and disjoint, X and Y together frequent.

    Every subset of a frequent set is in ``sets``, so one equi-join on the antecedent finds all confidences.
    """
    split = sets.where(F.size("itemset") > 1).select("itemset", "support", F.explode(subsets(F.col("itemset"))).alias("x")).where(F.size("x") < F.size("itemset"))
    if max_consequent is not None:
        split = split.where(F.size("itemset") - F.size("x") <= max_consequent)
    told = split.join(sets.select(F.col("itemset").alias("x"), F.col("support").alias("x_support")), "x")
    conf = F.col("support") / F.col("x_support")
    return told.where(conf >= min_conf).select("x", F.array_except("itemset", "x").alias("y"), "support", conf.alias("confidence"))


def with_lift(rules: DataFrame, sets: DataFrame, total: int) -> DataFrame:
    y = sets.select(F.col("itemset").alias("y"), F.col("support").alias("y_support"))
    return rules.join(y, "y").withColumn("lift", F.col("confidence") * total / F.col("y_support")).drop("y_support")


def cross_only(rules: DataFrame, dictionary: Dictionary, dimensions: int) -> DataFrame:
    """Rules whose items come from two dimensions at least."""
    n = dictionary.split(F.concat("x", "y"), list(range(dimensions)))
    return rules.where(sum((F.when(c > 0, 1).otherwise(0) for c in n), F.lit(0)) >= 2)


def rules_text(rules: DataFrame, dictionary: Dictionary, *more: str) -> DataFrame:
    return rules.select(dictionary.text(F.col("x")).alias("antecedent"), dictionary.text(F.col("y")).alias("consequent"), "support", "confidence", *more)


def maximal(sets: DataFrame) -> DataFrame:
    """Sets without a frequent superset. One with one item more is enough to look for."""
    covered = sets.select(F.explode(drop_one(F.col("itemset"))).alias("itemset")).distinct()
    return sets.join(covered, "itemset", "left_anti")


def top_k(itemsets: DataFrame, k: int) -> DataFrame:
    """The ``k`` most frequent itemsets of each size; ties by text."""
    from pyspark.sql import Window

    rank = F.row_number().over(Window.partitionBy("k").orderBy(F.desc("support"), "itemset"))
    return itemsets.withColumn("rank", rank).where(F.col("rank") <= k)
