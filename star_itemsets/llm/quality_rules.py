"""Quality rules with risk-controlled thresholds.

Each text gets measures; in each a larger value is worse. For every stratum (language) and measure, a labelled
holdout tests cut-offs from a fixed grid, loosest first: the exact binomial tail P(Bin(n, risk) <= k), with k of n
good texts above the cut-off, must stay under ``delta`` over the number of strata times measures (Bonferroni over
sequences, fixed-sequence testing inside one). With confidence 1 - delta no stratum then loses more than
``risk`` x measures of its good texts. Of the certified cut-offs the one that rejects most bad texts in excess of
good ones is used, the looser one on ties, none where that excess is not positive. A stratum with too few
labels certifies nothing and rejects nothing beyond the base rule.

All expressions are built-in functions. A text's measures are computed once and staged (a hundred bytes a row);
thresholds need one small aggregate of the labelled rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from star_itemsets.llm.common import HAS_WORD, fresh, let, sized, stage, table, words_of

WINDOW_WORDS = 8
#: Measure -> cut-offs, loosest first.
GRID = {
    "symbol_share": (0.5, 0.4, 0.3, 0.25, 0.2, 0.15, 0.1, 0.08),
    "shout_share": (0.9, 0.8, 0.6, 0.5, 0.4, 0.3, 0.2, 0.1),
    "capital_share": (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.25),
    "dup_line_share": (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2),
    "repeat_share": (0.9, 0.7, 0.5, 0.3, 0.25, 0.2, 0.15, 0.1),
    "word_length_off": (20.0, 12.0, 8.0, 6.0, 4.0, 3.0, 2.5, 2.0),
    "shortness": (1 / 20, 1 / 25, 1 / 30, 1 / 35, 1 / 40, 1 / 50, 1 / 60, 1 / 80),
}
RISK, DELTA = 0.0075, 0.05
TYPICAL_WORD = 6.0


def _repeated(h: Column) -> Column:
    """Positions of ``h`` (word hashes) inside windows of eight that occur twice or more."""

    def spread(v: Column) -> Column:
        def flagged(s: Column) -> Column:
            at = lambda j: F.get(s, j)["v"]
            twin = lambda e, j: ((j > 0) & (at(j - 1) == e["v"])) | F.coalesce(at(j + 1) == e["v"], F.lit(False))
            return F.sort_array(F.transform(F.filter(s, twin), lambda e: e["i"]))

        def covered(p: Column) -> Column:
            zero = F.struct(F.lit(-WINDOW_WORDS).alias("last"), F.lit(0).alias("n"))
            step = lambda a, i: F.struct(i.alias("last"), (a["n"] + F.least(F.lit(WINDOW_WORDS), i - a["last"])).alias("n"))
            return F.aggregate(p, zero, step, lambda a: a["n"])

        return let(let(F.sort_array(F.transform(v, lambda x, i: F.struct(x.alias("v"), i.alias("i")))), flagged), covered)

    n = F.size(h) - (WINDOW_WORDS - 1)
    hashes = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.xxhash64(*[F.get(h, i + d) for d in range(WINDOW_WORDS)]))
    return F.when(n < 2, 0).otherwise(let(hashes, lambda v: F.when(F.size(F.array_distinct(v)) == F.size(v), 0).otherwise(spread(v))))


def text_counts(text: Column) -> Column:
    """A struct of counts over the whole text; all 0 for null and empty texts."""
    safe = F.coalesce(text, F.lit(""))
    per_words = let(
        words_of(text),
        lambda w: F.struct(
            F.size(w).cast("long").alias("n_words"),
            F.length(F.array_join(w, "")).cast("long").alias("word_chars"),
            let(F.transform(w, lambda x: F.xxhash64(x)), _repeated).cast("long").alias("n_repeat_words"),
        ),
    )
    per_lines = let(F.filter(F.split(safe, "\n"), lambda x: F.rlike(x, F.lit(HAS_WORD))), lambda x: F.struct(F.size(x).cast("long").alias("n_lines"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines")))
    count = lambda p: F.regexp_count(safe, F.lit(p)).cast("long")
    return F.struct(per_words.alias("w"), per_lines.alias("l"), count(r"[#*$%&|<>]").alias("n_symbols"), count("!").alias("n_shouts"), count("[A-Z]").alias("n_capitals"))


def measured(docs: DataFrame, keep: list[str], text: str = "text", stratum: str = "lang") -> DataFrame:
    """The columns ``keep`` with counts, the base rule's verdict, the stratum and the measures of GRID."""
    c = F.col
    out = docs.select(*keep, F.coalesce(c(stratum).cast("string"), F.lit("")).alias("stratum"), text_counts(c(text)).alias("x"))
    out = out.select(*keep, "stratum", c("x.w.n_words").alias("n_words"), c("x.w.word_chars").alias("word_chars"), c("x.n_symbols").alias("n_symbols"), c("x.l.n_dup_lines").alias("n_dup_lines"), c("x.w.n_repeat_words").alias("n_repeat_words"), c("x.l.n_lines").alias("n_lines"), c("x.n_shouts").alias("n_shouts"), c("x.n_capitals").alias("n_capitals"))
    share = lambda a, b: F.coalesce(F.try_divide(a.cast("double"), b.cast("double")), F.lit(0.0))
    n, chars = c("n_words"), c("word_chars")
    return out.withColumns(
        {
            "base_failed": (n < 20) | (100 * c("n_repeat_words") > 30 * n),
            "symbol_share": share(c("n_symbols"), chars),
            "shout_share": share(c("n_shouts"), n),
            "capital_share": share(c("n_capitals"), chars),
            "dup_line_share": share(c("n_dup_lines"), c("n_lines")),
            "repeat_share": share(c("n_repeat_words"), n),
            "word_length_off": F.when(n > 0, F.abs(share(chars, n) - TYPICAL_WORD)).otherwise(0.0),
            "shortness": share(F.lit(1), n),
        }
    )


def binomial_tail(n: Column, k: Column, p: float) -> Column:
    """P(Bin(n, p) <= k) for k < n p; 1 above, where no test is wanted."""
    odds = p / (1 - p)
    n, k = n.cast("double"), k.cast("double")
    up = F.sequence(F.lit(1), F.greatest(k, F.lit(1)).cast("int"))
    log_top = F.when(k > 0, F.aggregate(up, F.lit(0.0), lambda a, j: a + F.log((n - j + 1) / j * odds))).otherwise(0.0)
    zero = F.struct(F.lit(1.0).alias("term"), F.lit(1.0).alias("sum"))

    def down(a: Column, j: Column) -> Column:
        term = a["term"] * (k - j + 1) / ((n - k + j) * odds)
        return F.struct(term.alias("term"), (a["sum"] + term).alias("sum"))

    below = F.when(k > 0, F.aggregate(up, zero, down, lambda a: a["sum"])).otherwise(1.0)
    return F.when(k >= n * p, 1.0).otherwise(F.exp(log_top + n * F.log(F.lit(1 - p)) + F.log(below)))


def thresholds(holdout: DataFrame, risk: float = RISK, delta: float = DELTA) -> DataFrame:
    """(stratum, measure, cutoff) from rows of ``measured`` with ``quality`` 0 or 1 that pass the base rule."""
    hits = []
    for m, cuts in GRID.items():
        for rank, cut in enumerate(cuts):
            over = F.col(m) > cut
            hits.append((m, rank, cut, F.count_if(over & (F.col("quality") == 1)), F.count_if(over & (F.col("quality") == 0))))
    counts = holdout.where("not base_failed and quality in (0, 1)").groupBy("stratum").agg(
        F.count_if(F.col("quality") == 1).alias("n"),
        F.array(*[F.struct(F.lit(m).alias("measure"), F.lit(r).alias("rank"), F.lit(float(cut)).alias("cutoff"), good.alias("k"), bad.alias("bad")) for m, r, cut, good, bad in hits]).alias("hits"),
    )
    counts = counts.withColumn("strata", F.count("*").over(Window.partitionBy()))  # a row for each stratum
    tests = counts.select("stratum", "n", "strata", F.inline("hits")).withColumn("p", binomial_tail(F.col("n"), F.col("k"), risk))
    run = Window.partitionBy("stratum", "measure").orderBy("rank")
    tests = tests.withColumn("worst", F.max("p").over(run))
    sure = tests.where((F.col("worst") <= delta / (F.col("strata") * len(GRID))) & (F.col("bad") > F.col("k")))
    best = F.max_by("cutoff", F.struct(F.col("bad") - F.col("k"), -F.col("rank")))
    return sure.groupBy("stratum", "measure").agg(best.alias("cutoff"))


def verdicts(rows: DataFrame, labels: DataFrame, key: str = "doc_id", risk: float = RISK, delta: float = DELTA) -> DataFrame:
    """Rows of ``measured`` with ``kept``: false if the base rule fails, or a measure exceeds its stratum's cut-off.

    ``rows`` is read twice, so stage it. Several labels of one key count as the lowest quality; null keys and null
    labels take no part. A key that several rows have is labelled in each.
    """
    known = labels.where(F.col(key).isNotNull() & F.col("quality").isNotNull()).groupBy(key).agg(F.min("quality").alias("quality"))
    cuts = thresholds(rows.join(known, key), risk, delta).groupBy("stratum").pivot("measure", list(GRID)).agg(F.first("cutoff"))
    cuts = stage(cuts.select("stratum", *[F.col(m).alias(f"cut_{m}") for m in GRID]), "cutoffs")
    cuts = sized(cuts, 400)
    over = [F.coalesce(F.col(m) > F.col(f"cut_{m}"), F.lit(False)) for m in GRID]
    fails = F.col("base_failed")
    for x in over:
        fails = fails | x
    return rows.join(cuts, "stratum", "left").withColumn("kept", ~fails).drop(*[f"cut_{m}" for m in GRID])


def query(spark, sf_dir: str) -> DataFrame:
    rows = stage(measured(table(spark, sf_dir, "documents"), ["doc_id"]), "quality")
    out = verdicts(rows, table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def filter_quality(docs: DataFrame, labels: DataFrame, key: str = "doc_id") -> DataFrame:
    """The rows of ``docs`` whose text is kept, with the columns of ``docs``, whatever their names.

    Rows are told apart by key and text; repeated rows share one verdict. Null and empty texts have no word and go; texts are measured
    whole. A null language is a stratum of its own; a null key is labelled by nothing. An empty table gives an empty one.
    """
    th, bad_key, bad_hash = fresh(docs, "text_hash", "bad_key", "bad_hash")
    hashed = docs.select(F.col(key), "text", "lang", F.xxhash64("text").alias(th))
    rows = stage(measured(hashed, [key, th]), "quality")
    bad = verdicts(rows, labels, key).where(~F.col("kept")).select(F.col(key).alias(bad_key), F.col(th).alias(bad_hash)).distinct()
    return docs.join(sized(stage(bad, "rejected"), 32), F.col(key).eqNullSafe(F.col(bad_key)) & (F.xxhash64(F.col("text")) == F.col(bad_hash)), "left_anti")


def oracle() -> str:
    cuts = " UNION ALL ".join(f"SELECT '{m}' AS measure, {r} AS rank, {float(c)!r}::DOUBLE AS cutoff" for m, cs in GRID.items() for r, c in enumerate(cs))
    return rf"""
WITH t AS (SELECT doc_id, coalesce(lang, '') AS stratum, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, stratum, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS w, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM t),
win AS (SELECT doc_id, i, array_to_string(list_slice(w, i, i + {WINDOW_WORDS - 1}), ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - {WINDOW_WORDS - 2})) AS i FROM w WHERE len(w) >= {WINDOW_WORDS})),
twice AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, s) AS c FROM win) WHERE c > 1),
rep AS (SELECT doc_id, count(DISTINCT i + d) AS n FROM twice, range(0, {WINDOW_WORDS}) x(d) GROUP BY 1),
c AS (SELECT w.doc_id, stratum, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
  len(regexp_extract_all(text, '[#*$%&|<>]'))::BIGINT AS n_symbols, len(l)::BIGINT AS n_lines, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines,
  coalesce(rep.n, 0)::BIGINT AS n_repeat_words, len(regexp_extract_all(text, '!')) AS n_shouts, len(regexp_extract_all(text, '[A-Z]')) AS n_capitals FROM w LEFT JOIN rep USING (doc_id)),
m AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed,
  coalesce(n_symbols::DOUBLE / nullif(word_chars, 0), 0) AS symbol_share, coalesce(n_shouts::DOUBLE / nullif(n_words, 0), 0) AS shout_share,
  coalesce(n_capitals::DOUBLE / nullif(word_chars, 0), 0) AS capital_share, coalesce(n_dup_lines::DOUBLE / nullif(n_lines, 0), 0) AS dup_line_share,
  coalesce(n_repeat_words::DOUBLE / nullif(n_words, 0), 0) AS repeat_share, coalesce(abs(word_chars::DOUBLE / nullif(n_words, 0) - {TYPICAL_WORD}), 0) AS word_length_off,
  coalesce(1::DOUBLE / nullif(n_words, 0), 0) AS shortness FROM c),
u AS (UNPIVOT (SELECT doc_id, stratum, base_failed, {', '.join(GRID)} FROM m) ON {', '.join(GRID)} INTO NAME measure VALUE value),
q AS (SELECT doc_id, min(quality) AS quality FROM labels WHERE quality IS NOT NULL GROUP BY 1),
g AS ({cuts}),
n AS (SELECT stratum, count(*) FILTER (quality = 1) AS n FROM m JOIN q USING (doc_id) WHERE NOT base_failed GROUP BY 1),
k AS (SELECT stratum, measure, rank, cutoff, count(*) FILTER (quality = 1 AND value > cutoff) AS k, count(*) FILTER (quality = 0 AND value > cutoff) AS bad FROM u JOIN q USING (doc_id) JOIN g USING (measure) WHERE NOT base_failed GROUP BY ALL),
p AS (SELECT *, CASE WHEN k >= n * {RISK} THEN 1 ELSE list_sum(list_transform(range(0, k + 1), lambda j: exp(lgamma(n + 1) - lgamma(j + 1) - lgamma(n - j + 1) + j * ln({RISK}) + (n - j) * ln(1 - {RISK})))) END AS p FROM k JOIN n USING (stratum)),
r AS (SELECT *, max(p) OVER (PARTITION BY stratum, measure ORDER BY rank) AS worst FROM p),
best AS (SELECT stratum, measure, arg_max(cutoff, (bad - k) * 1000 - rank) AS cutoff FROM r WHERE worst <= {DELTA} / ((SELECT count(*) FROM n) * {len(GRID)}) AND bad > k GROUP BY ALL),
over AS (SELECT DISTINCT doc_id FROM u JOIN best USING (stratum, measure) WHERE value > best.cutoff)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND doc_id NOT IN (SELECT doc_id FROM over) AS kept FROM m"""
