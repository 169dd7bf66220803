"""Join first, then mine: what mining without the join is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.operators.fact import reduced_fact, tid_counts
from star_itemsets.operators.items import LITERAL_ITEMS, frequent_dictionary, numbered, numbered_rows, raw_items
from star_itemsets.plans.measures import RunCost
from star_itemsets.plans.mine import MiningResult, flattened
from star_itemsets.schema import Attribute, StarSchema
from star_itemsets.sources.staging import stage


def joined(star: StarSchema) -> DataFrame:
    """The join of a star: its attributes, one row a fact row."""
    star = flattened(star)
    rows = star.fact.select(*[F.expr(star.links[d.name]).alias(f"key_{i}") for i, d in enumerate(star.dimensions)], *[F.expr(a.sql).alias(a.name) for a in star.fact_attributes])
    for i, d in enumerate(star.dimensions):
        rows = rows.join(d.frame.select(F.col(d.tid).alias(f"key_{i}"), *[F.expr(a.sql).alias(a.name) for a in d.attributes]), f"key_{i}")
    return rows.select(*[a.name for a in star.all_attributes])


def joined_bytes(star: StarSchema) -> DataFrame:
    """(joined_bytes, joined_rows): size of the join's attribute values as text, from key counts and without the join."""
    star = flattened(star)
    fact = reduced_fact(star)
    keys = [f"key_{i}" for i in range(len(star.dimensions))]
    size = lambda attributes: sum((F.coalesce(F.octet_length(F.expr(a.sql).cast("string")), F.lit(0)) for a in attributes), F.lit(0)).cast("long")
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias("bytes")
    out = fact.agg(total(size([Attribute(a.name) for a in star.fact_attributes])), F.count("*").alias("rows"))
    counts = tid_counts(fact, keys) if keys else None
    for k, d in zip(keys, star.dimensions, strict=True):
        wide = d.frame.select(F.col(d.tid).alias("tid"), size(d.attributes).alias("size"))
        held = counts.where(F.col("dimension") == k).join(wide, "tid")
        out = out.unionByName(held.agg(total(F.col("cnt") * F.col("size")), F.lit(0).cast("long").alias("rows")))
    return out.agg(F.sum("bytes").alias("joined_bytes"), F.sum("rows").alias("joined_rows"))


def _transactions(star: StarSchema, minsup: int) -> tuple[DataFrame, MiningResult]:
    """The staged join as rows of item numbers, by a dictionary that is counted from it."""
    rows, cost = joined(star), RunCost()
    attributes = [Attribute(a.name) for a in star.all_attributes]
    with cost.phase("join"):
        raw = stage(rows.select(raw_items(rows, attributes, 0).alias("items")), "joined")
    with cost.phase("mine"):
        dictionary = frequent_dictionary([raw.select("items", F.lit(1).alias("weight"))], [attributes], minsup)
        if len(dictionary) <= LITERAL_ITEMS:
            items = raw.select(numbered(F.col("items"), dictionary).alias("items"))
        else:
            items = numbered_rows(raw.withColumn("row", F.monotonically_increasing_id()), "row", dictionary).select(F.col("numbers").alias("items"))
    return items, MiningResult(None, dictionary, ["joined"], cost=cost)


def join_then_fpgrowth(star: StarSchema, minsup: int) -> MiningResult:
    """Pattern growth over the joined table. The threshold is a share there; half a row less avoids its rounding."""
    from pyspark.ml.fpm import FPGrowth

    rows, result = _transactions(star, minsup)
    n = rows.count()
    if not n or minsup > n:
        result.sets = rows.sparkSession.createDataFrame([], "itemset array<int>, support bigint")
        return result
    with result.cost.phase("mine"):
        model = FPGrowth(itemsCol="items", minSupport=(minsup - 0.5) / n).fit(rows)
        result.sets = model.freqItemsets.select(F.array_sort("items").alias("itemset"), F.col("freq").alias("support"))
    return result


def join_then_levelwise(star: StarSchema, minsup: int) -> MiningResult:
    """Candidates by size, each level counted over all rows of the joined table."""
    from star_itemsets.operators.local import mine_local

    rows, result = _transactions(star, minsup)
    with result.cost.phase("mine"):
        classes = rows.groupBy("items").agg(F.count("*").alias("weight")).select(F.col("items").alias("key"), "items", "weight")
        result.sets = mine_local(stage(classes, "classes"), minsup, None, "levelwise")[0].select("itemset", "support")
    return result


def join_then_cube(star: StarSchema, minsup: int) -> DataFrame:
    """(itemset, k, support) by an iceberg cube over the joined table: for single-valued attributes the definition itself."""
    rows = joined(star)
    names = rows.columns
    text = F.concat_ws("&", *[F.when(F.grouping(n) == 0, F.concat(F.lit(f"{n}="), F.col(n).cast("string"))) for n in names])
    k = sum((1 - F.grouping(n).cast("int") for n in names), F.lit(0))
    held = F.lit(True)
    for n in names:
        held = held & ((F.grouping(n) == 1) | F.col(n).isNotNull())
    out = rows.cube(*names).agg(F.count("*").alias("support"), text.alias("itemset"), k.alias("k"), held.alias("held"))
    return out.where(F.col("held") & (F.col("k") > 0) & (F.col("support") >= minsup)).select("itemset", "k", "support")
