"""Mixing sources to target weights by weighted sampling without replacement.

Targets: sources in the order of their names' code points, null last, weigh 5, 2, 1, repeating; together they take
150 % of all words, no source above twice its own; what exceeds that goes to the others by weight. A source takes
whole epochs first (target // size); the rest comes from exponential keys -ln(u) / w, u from a hash of the
document's key, w its quality weight: documents in key order until their summed sizes reach the rest. With ``fill`` the documents after
the first one that is too large are taken too, in key order, where they fit what is still open. Of the documents left over, the one whose size comes nearest to the gap closes it, if that brings the total nearer.

Rows that agree in key and text are one class with a count; as many rows of it are taken as fit. Which rows get the
additional copy is told by their rank, which is counted by partition first, so that no task ranks a class that holds a third of all rows.

The prefix sum never sorts a whole source in one task: keys fall in ``BINS`` bins of equal width in their logarithm (so weights only
shift them), bin totals are summed and prefix-summed (a few rows a source), and only the bin where the rest runs out is sorted by
class.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from star_itemsets.llm.common import fresh, sized, stage, table, word_count

WEIGHTS = (5, 2, 1)
SHARE, MOST = 1.5, 2.0
BINS, KEY_RANGE = 4096, (-12.0, 5.0)  # bins, and the logarithms of keys that they part


def quality_weight(text: Column) -> Column:
    """Between 0.05 and 1: the share of characters that aren't digits or symbols, squared."""
    odd = F.regexp_count(text, F.lit(r"[0-9#*$%&|<>{}\[\]=_~^+@!]"))
    return F.coalesce(F.greatest(F.lit(0.05), F.pow(1 - F.try_divide(odd, F.length(text)), F.lit(2.0))), F.lit(0.05))


def unit(key: Column) -> Column:
    """A number above 0 and below 1 from a hash of ``key``; the same in every run."""
    return (F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("null"))), 1, 12), 16, 10).cast("double") + 0.5) / float(2**48)


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """(source, source_size, target) from (source, source_size).

    Water filling in closed form: with sources in ascending order of cap over weight, a source is capped if the
    level that the remaining budget would give from it on reaches its cap. One row a source.
    """
    # null last: in code point order, that is binary order of UTF-8
    ranked = sizes.withColumn("rank", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.col("rank") % len(weights) + 1).cast("int"))
    whole, upto = Window.partitionBy(), Window.orderBy("fill", "rank").rowsBetween(Window.unboundedPreceding, -1)
    x = ranked.withColumn("w", w).withColumn("cap", most * F.col("source_size")).withColumn("fill", F.col("cap") / F.col("w"))
    x = x.withColumns({"budget": share * F.sum("source_size").over(whole), "all_w": F.sum("w").over(whole), "caps_before": F.coalesce(F.sum("cap").over(upto), F.lit(0.0)), "w_before": F.coalesce(F.sum("w").over(upto), F.lit(0.0))})
    x = x.withColumn("level", (F.col("budget") - F.col("caps_before")) / (F.col("all_w") - F.col("w_before")))
    x = x.withColumn("open_level", F.min(F.when(F.col("level") < F.col("fill"), F.struct("fill", "rank", "level"))).over(whole)["level"])
    target = F.when(F.col("open_level").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("open_level") * F.col("w")))
    return x.select("source", "source_size", target.alias("target"))


def _walk(classes: DataFrame, open_: Column) -> DataFrame:
    """``classes`` (source, bin, size, n, es_key, row_hash, with the columns of ``open_``) with ``now``: how many rows of each a walk in
    key order takes until the first that exceeds what is open. Classes behind that one may be missing."""
    per_bin = classes.groupBy("source", "bin").agg(F.sum(F.col("size") * F.col("n")).alias("bin_size"))
    order = Window.partitionBy("s").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    per_bin = per_bin.withColumnsRenamed({"source": "s", "bin": "b"}).withColumn("before", F.coalesce(F.sum("bin_size").over(order), F.lit(0)))
    x = classes.join(per_bin, F.col("source").eqNullSafe(F.col("s")) & (F.col("bin") == F.col("b"))).drop("s", "b").where(F.col("before") < open_)
    inside = F.col("before") + F.col("bin_size") <= open_
    earlier = F.coalesce(F.sum(F.col("size") * F.col("n")).over(Window.partitionBy("source").orderBy("es_key", "row_hash").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    edge = x.where(~inside).withColumn("room", open_ - F.col("before") - earlier)
    edge = edge.withColumn("now", F.greatest(F.lit(0), F.least(F.col("n"), F.floor(F.col("room") / F.col("size")))).cast("long")).drop("room")
    return x.where(inside).withColumn("now", F.col("n")).unionByName(edge).drop("before", "bin_size")


def _chosen(classes: DataFrame, goals: DataFrame, fill: bool) -> DataFrame:
    """(s, h, extra): how many rows of a class get a copy beyond the epochs. ``classes`` have no size of 0.

    A round takes rows up to the first one that doesn't fit; that one never fits later, as what is open only shrinks. The
    last row taken is the one whose size comes nearest to the gap.
    """
    source = lambda a, b: F.col(a).eqNullSafe(F.col(b))
    gap = stage(goals.where("rest > 0").select(F.col("source").alias("s"), F.col("rest").alias("gap")), "gap")
    left, taken = classes, None
    while True:
        tried = left.join(sized(gap, 40), source("source", "s")).drop("s").where("gap > 0")
        if taken is not None:
            tried = tried.where("size <= gap")
        now = stage(_walk(tried, F.col("gap")).where("now > 0").select(F.col("source").alias("s"), F.col("row_hash").alias("h"), "size", "now"), "taken")
        if now.isEmpty():
            break
        taken = now if taken is None else taken.unionByName(now)
        sums = now.groupBy(F.col("s").alias("t")).agg(F.sum(F.col("size") * F.col("now")).alias("sum"))
        gap = stage(gap.join(sums, source("s", "t"), "left").select("s", (F.col("gap") - F.coalesce("sum", F.lit(0))).alias("gap")), "gap")
        gone = sized(now.select("s", "h", "now"), 40)
        left = left.join(gone, source("source", "s") & (F.col("row_hash") == F.col("h")), "left").withColumn("n", F.col("n") - F.coalesce("now", F.lit(0))).where("n > 0").drop("s", "h", "now")
        if not fill:
            break
        left = stage(left.join(sized(gap, 40), source("source", "s")).where("size <= 2 * gap").drop("s", "gap"), "left")
    off = F.abs(F.col("gap") - F.col("size"))
    closing = left.join(sized(gap, 40), source("source", "s")).where((F.col("gap") > 0) & (off < F.col("gap"))).groupBy("s").agg(F.min(F.struct(off.alias("off"), "es_key", "row_hash")).alias("pick"))
    extra = closing.select("s", F.col("pick.row_hash").alias("h"), F.lit(1).cast("long").alias("now"))
    if taken is not None:
        extra = extra.unionByName(taken.select("s", "h", "now"))
    return stage(extra.groupBy("s", "h").agg(F.sum("now").alias("extra")), "extra")


def _ranked(rows: DataFrame, by: list[str], uid: str, rank: str) -> DataFrame:
    """Staged ``rows`` with their rank, from 1, among those that agree in ``by``: counted by partition, then inside each."""
    pid, before, n = fresh(rows, "pid", "before", "n_of")
    at = F.shiftright(uid, 33)
    keys = fresh(rows, *(f"{c}_of" for c in by))
    counts = rows.groupBy(*[F.col(c).alias(k) for c, k in zip(by, keys, strict=True)], at.alias(pid)).agg(F.count("*").alias(n))
    counts = counts.withColumn(before, F.coalesce(F.sum(n).over(Window.partitionBy(*keys).orderBy(pid).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    same = at == F.col(pid)
    for c, k in zip(by, keys, strict=True):
        same = same & F.col(c).eqNullSafe(F.col(k))
    inside = F.row_number().over(Window.partitionBy(*by, pid).orderBy(uid))
    return rows.join(counts, same).withColumn(rank, F.col(before) + inside).drop(*keys, pid, before, n)


def _planned(docs: DataFrame, key: str, text: str, source: str, weights: tuple[int, ...], share: float, most: float, fill: bool) -> tuple[DataFrame, DataFrame]:
    """The rows (key, row_hash, source, size, uid), and the classes of the mix: (source, row_hash, n, source_size, target, epochs, extra)."""
    rows = docs.select(F.col(key).alias("key"), F.xxhash64(key, text).alias("row_hash"), F.col(source).cast("string").alias("source"), word_count(F.col(text)).alias("size"), quality_weight(F.col(text)).alias("weight"))
    rows = rows.withColumn("es_key", -F.log(unit(F.col("key"))) / F.col("weight"))
    lo, hi = KEY_RANGE
    rows = rows.withColumn("bin", F.greatest(F.lit(0), F.least(F.lit(BINS - 1), F.floor((F.log("es_key") - lo) / (hi - lo) * BINS))).cast("int"))
    rows = stage(rows.drop("weight").withColumn("uid", F.monotonically_increasing_id()), "mix")
    classes = rows.groupBy("source", "row_hash").agg(F.count("*").alias("n"), F.first("size").alias("size"), F.first("es_key").alias("es_key"), F.first("bin").alias("bin"))
    classes = stage(classes, "classes")
    goals = targets(classes.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size")), weights, share, most)
    goals = goals.withColumn("epochs", F.coalesce(F.floor(F.try_divide(F.col("target"), F.col("source_size"))), F.lit(0)))
    goals = stage(goals.withColumn("rest", F.round(F.col("target") - F.col("epochs") * F.col("source_size")).cast("long")), "goals")
    extra = _chosen(classes.where("size > 0"), goals, fill)
    told = classes.join(sized(goals.withColumnRenamed("source", "g"), 60), F.col("source").eqNullSafe(F.col("g")))
    told = told.join(sized(extra, 40), F.col("source").eqNullSafe(F.col("s")) & (F.col("row_hash") == F.col("h")), "left")
    epochs = F.when(F.col("size") > 0, F.col("epochs")).otherwise(0).cast("long")
    plan = told.select("source", "row_hash", "n", "source_size", "target", epochs.alias("epochs"), F.coalesce("extra", F.lit(0)).alias("extra"))
    return rows, stage(plan, "plan")


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: float = MOST, fill: bool = True) -> DataFrame:
    """(key, row_hash, source, size, source_size, target, copies, taken) for every row of ``docs``.

    ``copies`` is how often the mix has the document, ``taken`` is copies x size. Null and empty texts have size 0
    and take nothing; texts are counted whole. Rows that agree in key, text and source are repeated rows: each counts, they share a
    sampling key, and those ranked first get the additional copy. Ties are ordered by hash; a null key is a key like others.
    ``fill`` goes on past a document that is too large with those that fit; without it the first such document ends the walk.
    A source of size 0 has target 0. An empty table gives an empty table. Only the three columns are read.
    """
    rows, plan = _planned(docs, key, text, source, weights, share, most, fill)
    plan = plan.withColumnsRenamed({"source": "s", "row_hash": "h"})
    x = rows.select("key", "row_hash", "source", "size", "uid").join(plan, F.col("source").eqNullSafe(F.col("s")) & (F.col("row_hash") == F.col("h"))).drop("s", "h")
    parted = (F.col("extra") > 0) & (F.col("extra") < F.col("n"))
    ranked = _ranked(stage(x.where(parted), "parted"), ["source", "row_hash"], "uid", "rank")
    x = x.where(~parted).withColumn("copies", F.col("epochs") + F.when(F.col("extra") > 0, 1).otherwise(0)).unionByName(ranked.withColumn("copies", F.col("epochs") + F.when(F.col("rank") <= F.col("extra"), 1).otherwise(0)).drop("rank"))
    return x.select("key", "row_hash", "source", "size", "source_size", "target", F.col("copies").cast("long").alias("copies"), (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def apply_mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", fill: bool = True) -> DataFrame:
    """The rows of ``docs`` as often as the mix takes them, with the columns of ``docs``, whatever their names.

    Null and empty texts are never taken. Of repeated rows (same key, text and source) those ranked first get an additional copy; if
    they differ in other columns, any of them may. An empty table gives an empty table.
    """
    s, h, n, epochs, extra, uid, rank = names = fresh(docs, "mix_source", "mix_hash", "mix_n", "epochs", "extra", "uid", "rank")
    _, plan = _planned(docs, key, text, source, WEIGHTS, SHARE, MOST, fill)
    plan = plan.where("epochs + extra > 0").select("source", "row_hash", "n", "epochs", "extra").toDF(*names[:5])
    plan = sized(stage(plan, "taken"), 60)
    x = docs.join(plan, F.col(source).cast("string").eqNullSafe(F.col(s)) & (F.xxhash64(key, text) == F.col(h)))
    parted = (F.col(extra) > 0) & (F.col(extra) < F.col(n))
    ranked = _ranked(stage(x.where(parted).withColumn(uid, F.monotonically_increasing_id()), "parted"), [s, h], uid, rank)
    times = lambda first: F.explode(F.array_repeat(F.lit(0), (F.col(epochs) + F.when(first, 1).otherwise(0)).cast("int")))
    whole = x.where(~parted).withColumn(rank, times(F.col(extra) > 0)).select(*docs.columns)
    return whole.unionByName(ranked.withColumn(rank, times(F.col(rank) <= F.col(extra))).select(*docs.columns))


def query(spark, sf_dir: str) -> DataFrame:
    out = mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return out.select(F.col("key").alias("doc_id"), "size", "source_size", "target", "taken")


ORACLE = rf"""
WITH d AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
  coalesce(greatest(0.05, pow(1 - len(regexp_extract_all(text, '[0-9#*$%&|<>{{}}\[\]=_~^+@!]')) / nullif(length(text), 0), 2)), 0.05) AS weight,
  (('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'null')), 1, 12))::BIGINT + 0.5) / 281474976710656 AS u FROM documents),
k AS (SELECT *, -ln(u) / weight AS es_key FROM d),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY 1),
r AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS rank FROM s),
c AS (SELECT *, [5.0, 2.0, 1.0][(rank % 3 + 1)::INT]::DOUBLE AS w, {MOST} * source_size AS cap FROM r),
f AS (SELECT *, cap / w AS fill, {SHARE} * sum(source_size) OVER () AS budget, sum(w) OVER () AS all_w FROM c),
g AS (SELECT *, (budget - coalesce(sum(cap) OVER before, 0)) / (all_w - coalesce(sum(w) OVER before, 0)) AS level FROM f WINDOW before AS (ORDER BY fill, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
o AS (SELECT arg_min(level, (fill, rank)) FILTER (level < fill) AS open_level FROM g),
t AS (SELECT source, source_size, CASE WHEN open_level IS NULL THEN cap ELSE least(cap, open_level * w) END::DOUBLE AS target FROM g, o),
e AS (SELECT *, coalesce(floor(target / nullif(source_size, 0)), 0)::BIGINT AS epochs FROM t),
x AS (SELECT k.*, source_size, target, epochs, round(target - epochs * source_size)::BIGINT AS rest FROM k JOIN e ON k.source IS NOT DISTINCT FROM e.source),
y AS (SELECT *, row_number() OVER (PARTITION BY source ORDER BY es_key) AS place FROM x),
walk AS (WITH RECURSIVE w(source, doc_id, place, gap, chosen) AS (SELECT DISTINCT source, NULL::BIGINT, 0::BIGINT, rest, false FROM x
  UNION ALL SELECT y.source, y.doc_id, y.place, CASE WHEN y.size > 0 AND y.size <= w.gap THEN w.gap - y.size ELSE w.gap END, y.size > 0 AND y.size <= w.gap
  FROM w JOIN y ON y.source IS NOT DISTINCT FROM w.source AND y.place = w.place + 1) SELECT * FROM w),
z AS (SELECT y.*, walk.chosen FROM y JOIN walk ON y.doc_id = walk.doc_id),
gap AS (SELECT source, min(gap) AS gap FROM walk GROUP BY 1),
pick AS (SELECT z.source, arg_min(doc_id, (abs(gap - size), es_key)) AS doc_id FROM z JOIN gap ON z.source IS NOT DISTINCT FROM gap.source WHERE NOT chosen AND size > 0 AND abs(gap - size) < gap GROUP BY 1)
SELECT z.doc_id, size, source_size, target, (size * (epochs + CASE WHEN chosen OR pick.doc_id IS NOT NULL THEN 1 ELSE 0 END))::BIGINT AS taken
FROM z LEFT JOIN pick ON z.source IS NOT DISTINCT FROM pick.source AND z.doc_id = pick.doc_id"""
