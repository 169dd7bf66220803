"""Binding two dimensions: all frequent itemsets with items of both, counted through condensed keys.

The support of X from one dimension with Y from the other is the sum of cnt over pairs of keys (a, b) with X in a and Y in
b. Three engines count it:

* ``relational``: joins and a partial sum; the default for any size.
* ``tidlist``: sparse lists as maps; X's reach (its tid-list in the other dimension) intersected with Y's list.
* ``bitmap``: Y as a bitmap over the other dimension's keys; X's reach as bitmaps of the binary digits of its counts.

Reach must be taken from X's own keys. Intersecting the reaches of two parts of X by minimum would only bound it: two keys with
one part each may meet the same b.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from star_itemsets.functions.itemsets import drop_one, last, prefix
from star_itemsets.functions.tidlists import tl_collect, tl_intersect, tl_total
from star_itemsets.sources.staging import stage

ONE_SHOT_ROWS, ONE_SHOT_WIDTH = 400_000_000, 1000


@dataclass
class Bound:
    """Sets of both dimensions (itemset, support), members of the derived one, and its condensed fact."""

    sets: DataFrame
    members: DataFrame | None
    compact: DataFrame
    trace: list[dict] = field(default_factory=list)


def reach(pair: DataFrame, left: DataFrame) -> DataFrame:
    """(itemset, b, cnt): the tid-list of each itemset of ``left`` (itemset, key) in the other dimension."""
    return pair.join(left.withColumnRenamed("key", "a"), "a").groupBy("itemset", "b").agg(F.sum("cnt").alias("cnt"))


def bind_pairs(pair: DataFrame, left: DataFrame, right: DataFrame, minsup: int) -> DataFrame:
    """(x, y, support) of all pairs of itemsets from both sides that reach ``minsup``; one shuffle with partial sums."""
    rows = pair.join(left.select(F.col("itemset").alias("x"), F.col("key").alias("a")), "a").join(right.select(F.col("itemset").alias("y"), F.col("key").alias("b")), "b")
    return rows.groupBy("x", "y").agg(F.sum("cnt").alias("support")).where(F.col("support") >= minsup)


def generate_candidates(level: DataFrame, prune_subsets: bool = True, alike: list[int] | None = None) -> DataFrame:
    """Sets one item larger, merged from two of ``level`` (itemset) that differ in the last item only.

    With ``prune_subsets`` every subset with one item less must be in the level. ``alike`` gives each item a number that it shares with
    the items it never occurs with, the other values of its single-valued attribute; those aren't merged.
    """
    half = level.select(prefix(F.col("itemset")).alias("p"), last(F.col("itemset")).alias("x"))
    merged = half.join(half.withColumnRenamed("x", "y"), "p").where("x < y")
    if alike:
        number = F.from_json(F.lit(json.dumps(alike)), "array<int>")
        merged = merged.where(F.get(number, F.col("x")) != F.get(number, F.col("y")))
    merged = merged.select(F.concat("p", F.array("x", "y")).alias("itemset"))
    if not prune_subsets:
        return merged
    parts = merged.select("itemset", F.explode(drop_one(F.col("itemset"))).alias("part"))
    held = parts.join(level.select(F.col("itemset").alias("part")), "part", "left_semi").groupBy("itemset").count()
    return held.where(F.col("count") == F.size("itemset")).select("itemset")


def count_candidates(candidates: DataFrame, pair: DataFrame, left: DataFrame, right: DataFrame, engine: str = "relational") -> DataFrame:
    """(x, y, support) of candidates (x, y). Lists are first restricted to the sets still alive (semi-joins)."""
    xs = left.join(candidates.select(F.col("x").alias("itemset")).distinct(), "itemset", "left_semi")
    ys = right.join(candidates.select(F.col("y").alias("itemset")).distinct(), "itemset", "left_semi").select(F.col("itemset").alias("y"), F.col("key").alias("b"))
    reached = reach(pair, xs).withColumnRenamed("itemset", "x")
    if engine == "relational":
        return reached.join(ys, "b").join(candidates, ["x", "y"]).groupBy("x", "y").agg(F.sum("cnt").alias("support"))
    numbers = _numbered(pair)
    reached = reached.join(numbers, "b").select("x", "tid", "cnt")
    own = ys.join(numbers, "b").select("y", "tid", "total")
    count = {"tidlist": _by_lists, "bitmap": _by_bitmaps}[engine]
    return count(candidates, reached, own)


def _numbered(pair: DataFrame) -> DataFrame:
    """(b, tid, total): whole numbers for the keys of the right side, for lists and bitmaps."""
    keys = pair.groupBy("b").agg(F.sum("cnt").alias("total"))
    return stage(keys.withColumn("tid", F.monotonically_increasing_id()), "numbers")


def _by_lists(candidates: DataFrame, reached: DataFrame, own: DataFrame) -> DataFrame:
    xs = reached.groupBy("x").agg(tl_collect("tid", "cnt").alias("lx"))
    ys = own.groupBy("y").agg(tl_collect("tid", "total").alias("ly"))
    return candidates.join(xs, "x").join(ys, "y").select("x", "y", tl_total(tl_intersect(F.col("lx"), F.col("ly"))).alias("support"))


def _by_bitmaps(candidates: DataFrame, reached: DataFrame, own: DataFrame) -> DataFrame:
    """Support as the sum over binary digits p of 2^p times the bits common to Y and X's digit p, by bucket of keys."""
    at = F.bitmap_bit_position(F.col("tid"))
    bucket = F.bitmap_bucket_number(F.col("tid"))
    digits = F.explode(F.filter(F.sequence(F.lit(0), F.floor(F.log2(F.col("cnt"))).cast("int")), lambda p: F.getbit(F.col("cnt"), p) == 1))
    xs = reached.select("x", bucket.alias("bucket"), at.alias("at"), digits.alias("digit")).groupBy("x", "bucket", "digit").agg(F.bitmap_construct_agg("at").alias("bits"))
    ys = own.select("y", bucket.alias("bucket"), at.alias("at")).groupBy("y", "bucket").agg(F.bitmap_construct_agg("at").alias("y_bits"))
    met = candidates.join(xs, "x").join(ys, ["y", "bucket"]).select("x", "y", "bucket", "digit", F.explode(F.array("bits", "y_bits")).alias("bits"))
    both = met.groupBy("x", "y", "bucket", "digit").agg(F.bitmap_and_agg("bits").alias("bits"))
    return both.groupBy("x", "y").agg(F.sum(F.bitmap_count("bits") * F.pow(F.lit(2.0), F.col("digit")).cast("long")).alias("support"))


def bind(
    compact: DataFrame, a: str, b: str, left: tuple[DataFrame, DataFrame], right: tuple[DataFrame, DataFrame], minsup: int, span: tuple[int, int],
    max_len: int | None = None, engine: str = "relational", strategy: str = "auto", prune_subsets: bool = True, is_last: bool = False, alike: list[int] | None = None,
) -> Bound:
    """Bind the dimensions of keys ``a`` and ``b``; items within ``span`` (from, below) are the right one's.

    ``one_shot`` counts all pairs of local sets at once, ``levelwise`` grows mixed sets from those one item smaller;
    ``auto`` takes one shot if that adds up at most ONE_SHOT_ROWS counters, and ONE_SHOT_WIDTH for a pair of keys. A last bind keeps no
    members.
    """
    (sets_a, in_a), (sets_b, in_b) = left, right
    pair = stage(compact.groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(F.sum("cnt").alias("cnt")), "pair")
    in_a, in_b = (stage(m, "members") for m in (in_a, in_b))
    if strategy == "auto":
        most = min(ONE_SHOT_ROWS, ONE_SHOT_WIDTH * pair.count())
        strategy = "one_shot" if engine == "relational" and _increments(pair, in_a, in_b) <= most else "levelwise"
    trace: list[dict] = []
    if strategy == "one_shot":
        rows = bind_pairs(pair, in_a, in_b, minsup)
        mixed = stage(rows if max_len is None else rows.where(F.size("x") + F.size("y") <= max_len), "mixed")
    else:
        mixed = _levelwise(pair, sets_a, sets_b, in_a, in_b, minsup, span, max_len, engine, prune_subsets, trace, alike)
    joined = mixed.select(_both(F.col("x"), F.col("y")).alias("itemset"), "support")
    sets = sets_a.select("itemset", "support").unionByName(sets_b.select("itemset", "support")).unionByName(joined)
    if is_last:
        return Bound(sets, None, compact, trace)
    return Bound(sets, rekey_lists(pair, in_a, in_b, mixed), derive_dimension(compact, a, b), trace)


def _both(x: Column, y: Column) -> Column:
    """Items are numbered in declared order, whatever the order of binding."""
    return F.array_sort(F.concat(x, y))


def _increments(pair: DataFrame, in_a: DataFrame, in_b: DataFrame) -> int:
    n = lambda m, k, c: m.groupBy(F.col("key").alias(k)).agg(F.count("*").alias(c))
    return pair.join(n(in_a, "a", "na"), "a").join(n(in_b, "b", "nb"), "b").agg(F.coalesce(F.sum(F.col("na") * F.col("nb")), F.lit(0))).first()[0]


def _levelwise(pair, sets_a, sets_b, in_a, in_b, minsup, span, max_len, engine, prune_subsets, trace, alike) -> DataFrame:
    """Mixed sets by size. The store of a size holds pure and mixed sets alike: a mixed set whose left part grows to two items
    has a pure parent."""
    single = lambda m: m.where(F.size("itemset") == 1)
    spark = pair.sparkSession
    if max_len == 1:
        return spark.createDataFrame([], "x array<int>, y array<int>, support bigint")
    pure = sets_a.select("itemset").unionByName(sets_b.select("itemset"))
    xs = single(sets_a).select(F.col("itemset").alias("x"))
    if engine == "relational":
        found = bind_pairs(pair, single(in_a), single(in_b), minsup)
    else:  # the candidate pairs are the product of two short lists of items
        pairs = xs.withColumn("one", F.lit(1)).join(single(sets_b).select(F.col("itemset").alias("y"), F.lit(1).alias("one")), "one").drop("one")
        found = count_candidates(pairs, pair, in_a, in_b, engine).where(F.col("support") >= minsup)
    level, out, size = stage(found, "level"), None, 2
    is_right = lambda i: (i >= span[0]) & (i < span[1])
    while True:
        n = level.count()
        trace.append({"size": size, "mixed": n})
        out = level if out is None else out.unionByName(level)
        if not n or size == max_len:
            return out
        store = pure.where(F.size("itemset") == size).unionByName(level.select(_both(F.col("x"), F.col("y")).alias("itemset")))
        merged = generate_candidates(store, prune_subsets, alike)
        x, y = F.filter("itemset", lambda i: ~is_right(i)), F.filter("itemset", is_right)
        candidates = stage(merged.select(x.alias("x"), y.alias("y")).where((F.size("x") > 0) & (F.size("y") > 0)), "candidates")
        trace[-1]["next_candidates"] = candidates.count()
        if not trace[-1]["next_candidates"]:
            return out
        level = stage(count_candidates(candidates, pair, in_a, in_b, engine).where(F.col("support") >= minsup), "level")
        size += 1


def derive_dimension(compact: DataFrame, a: str, b: str) -> DataFrame:
    """The condensed fact with one key for both. Keys are arrays and those of two dimensions share no element, so the new key
    is their concatenation and needs no numbering."""
    rest = [c for c in compact.columns if c not in (a, b, "cnt")]
    return stage(compact.groupBy(F.concat(a, b).alias(a), *rest).agg(F.sum("cnt").alias("cnt")), "compact")


def rekey_lists(pair: DataFrame, in_a: DataFrame, in_b: DataFrame, mixed: DataFrame) -> DataFrame:
    """Members of the derived dimension: the lists of both sides in its keys, and those of the mixed sets."""
    keys = pair.select("a", "b", F.concat("a", "b").alias("key"))
    xs, ys = in_a.select(F.col("itemset").alias("x"), F.col("key").alias("a")), in_b.select(F.col("itemset").alias("y"), F.col("key").alias("b"))
    from_a, from_b = keys.join(xs, "a"), keys.join(ys, "b")
    both = from_a.join(ys, "b").join(mixed.select("x", "y"), ["x", "y"]).select(_both(F.col("x"), F.col("y")).alias("itemset"), "key")
    return from_a.select(F.col("x").alias("itemset"), "key").unionByName(from_b.select(F.col("y").alias("itemset"), "key")).unionByName(both)


def binding_order(sizes: list[int]) -> list[int]:
    """Places of the dimensions by increasing size, which stands in for the size of their joins."""
    return sorted(range(len(sizes)), key=lambda i: (sizes[i], i))
