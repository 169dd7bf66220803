"""Line dedup: windows of three consecutive lines that occur again, anywhere, go; the first occurrence stays.

Lines are what ``\\n`` parts; those without a word are skipped when windows are formed and never removed. A text of
one or two lines with words is one window. With ``long_runs`` every run of one or two lines of more than ``LONG`` words
together is a window too, in texts of any number of lines. The first occurrence of a window is the one with the least
(doc_id, position); a line goes if any later occurrence covers it. So each line's content stays at its earliest
place. Windows are told apart by two independent 64-bit hashes.

Window counts are aggregated before they are joined, so a very common window meets no single task; the join on the
window hash is one that adaptive execution can split. The list of repeated places by document is staged and measured: if
small it is broadcast and no text moves, else texts move once, for a join on the document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from star_itemsets.llm.common import HAS_WORD, fresh, let, stage, table, word_count

LINES, LONG = 3, 50
BROADCAST_BYTES = 32 << 20


def _content(lines: Column) -> Column:
    """Indices, from 0, of the lines that have a word."""
    return F.filter(F.transform(lines, lambda x, i: F.when(F.rlike(x, F.lit(HAS_WORD)), i)), lambda i: i.isNotNull())


def _windows(text: Column, long_runs: bool) -> Column:
    """Place of the first line, number of lines at most and two hashes for each window; empty without a word."""

    def window(x: Column, i: Column, n: int) -> Column:
        return let(F.slice(x, i, n), lambda w: F.struct((i - 1).alias("at"), F.lit(n).alias("n"), F.xxhash64(w).alias("a"), F.xxhash64(F.lit("second"), w).alias("b")))

    def build(x: Column) -> Column:
        last = F.greatest(F.size(x) - (LINES - 1), F.lit(1))
        return F.when(F.size(x) == 0, F.array().cast("array<struct<at:int,n:int,a:bigint,b:bigint>>")).otherwise(F.transform(F.sequence(F.lit(1), last), lambda i: window(x, i, LINES)))

    def runs(x: Column, sizes: Column, n: int) -> Column:
        # a text of n lines is a window already
        starts = F.filter(F.sequence(F.lit(1), F.greatest(F.size(x) - (n - 1), F.lit(1))), lambda i: (F.size(x) > n) & (sum((F.get(sizes, i - 1 + d) for d in range(n)), F.lit(0)) > LONG))
        return F.transform(starts, lambda i: window(x, i, n))

    def with_runs(x: Column) -> Column:
        return let(F.transform(x, word_count), lambda sizes: F.concat(build(x), *[runs(x, sizes, n) for n in range(1, LINES)]))

    return let(F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: F.rlike(x, F.lit(HAS_WORD))), with_runs if long_runs else build)


def _rebuilt(text: Column, starts: Column) -> Column:
    """The text without the lines that the windows at ``starts`` cover."""

    def kept(lines: Column, content: Column) -> Column:
        covered = F.flatten(F.transform(starts, lambda s: F.slice(content, s["at"] + 1, s["n"])))
        left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), covered)
        return F.struct(F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n").alias("text"), (F.size(lines) - F.size(left)).alias("gone"))

    return let(F.split(text, "\n"), lambda lines: let(_content(lines), lambda content: kept(lines, content)))


def dedup_lines(docs: DataFrame, key: str = "doc_id", text: str = "text", long_runs: bool = False) -> DataFrame:
    """``docs`` with repeated lines taken out of ``text``, and with ``lines_removed``.

    Every row stays: null and empty texts as they are, a text that is all repeats becomes empty. Rows that agree in
    key and text count as one occurrence and are treated alike. A null key comes before all others. Other columns
    pass through; a column named ``lines_removed`` is replaced. ``long_runs`` also finds repeats of one or two lines of
    more than ``LONG`` words, beside any neighbours.
    """
    gone, th, pos, starts, k, h, k_there, th_there = fresh(docs, "lines_removed_new", "text_hash", "pos", "starts", "key", "h", "key_there", "hash_there")
    occ = docs.select(F.col(key).alias(k), F.xxhash64(text).alias(th), F.explode(_windows(F.col(text), long_runs)).alias(h)).select(k, th, F.struct(f"{h}.at", f"{h}.n").alias(pos), F.col(f"{h}.a").alias("a"), F.col(f"{h}.b").alias("b"))
    place = F.struct(F.col(k), F.col(f"{pos}.at"))
    again = occ.groupBy("a", "b").agg(F.min(place).alias("first"), F.max(place).alias("last")).where(F.col("first") != F.col("last")).select("a", "b", "first")
    later = occ.join(again, ["a", "b"]).where(place > F.col("first")).groupBy(k, th).agg(F.sort_array(F.collect_set(pos)).alias(starts))
    later = stage(later.withColumnsRenamed({k: k_there, th: th_there}), "repeats")
    rows, places = later.agg(F.count("*"), F.coalesce(F.sum(F.size(starts)), F.lit(0))).first()
    if 48 * rows + 8 * places <= BROADCAST_BYTES:
        later = F.broadcast(later)
    joined = docs.withColumn(th, F.xxhash64(text)).join(later, F.col(key).eqNullSafe(F.col(k_there)) & (F.col(th) == F.col(th_there)), "left")
    new = F.when(F.col(starts).isNotNull(), _rebuilt(F.col(text), F.col(starts)))
    out = joined.withColumn(gone, new)
    return out.select(
        *[F.coalesce(F.col(f"{gone}.text"), F.col(text)).alias(text) if c == text else F.col(c) for c in docs.columns if c != "lines_removed"],
        F.coalesce(F.col(f"{gone}.gone"), F.lit(0)).cast("long").alias("lines_removed"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    out = dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"), long_runs=True)
    return out.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "lines_removed")


ORACLE = r"""
WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents WHERE text IS NOT NULL),
c AS (SELECT doc_id, i, line, row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS r, count(*) OVER (PARTITION BY doc_id) AS n FROM l WHERE regexp_matches(line, '[^\x20\x09-\x0D]')),
w AS (SELECT doc_id, r, n, list(line) OVER (PARTITION BY doc_id ORDER BY r ROWS BETWEEN CURRENT ROW AND 2 FOLLOWING) AS win FROM c),
x AS (SELECT *, len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) AS words FROM c),
p AS (SELECT doc_id, r, n, line, words, lead(line) OVER d AS line2, words + lead(words) OVER d AS words2 FROM x WINDOW d AS (PARTITION BY doc_id ORDER BY r)),
o AS (SELECT doc_id, r, win FROM w WHERE r = 0 OR r <= n - 3 UNION ALL SELECT doc_id, r, [line] FROM p WHERE n > 1 AND words > 50 UNION ALL SELECT doc_id, r, [line, line2] FROM p WHERE n > 2 AND r <= n - 2 AND words2 > 50),
f AS (SELECT win, min((doc_id, r)) AS first FROM o GROUP BY win),
later AS (SELECT doc_id, r, len(win) AS lines FROM o JOIN f USING (win) WHERE (doc_id, r) > first),
gone AS (SELECT DISTINCT doc_id, unnest(range(r, r + lines)) AS r FROM later),
g AS (SELECT c.doc_id, c.i FROM c JOIN gone USING (doc_id, r)),
kept AS (SELECT l.doc_id, string_agg(line, chr(10) ORDER BY i) AS text FROM l ANTI JOIN g USING (doc_id, i) GROUP BY 1),
num AS (SELECT doc_id, count(*) AS lines_removed FROM g GROUP BY 1)
SELECT d.doc_id, coalesce(kept.text, '') AS text, coalesce(lines_removed, 0)::BIGINT AS lines_removed
FROM documents d LEFT JOIN kept USING (doc_id) LEFT JOIN num USING (doc_id)"""
