"""URL filters, quality rules, line dedup and mixing."""

import math

import pytest
import reference as ref
from pyspark.sql import functions as F

from star_itemsets.llm import line_dedup, mixing, quality_rules, url_filters
from star_itemsets.llm.url_filters import LISTED_RULES, PATTERN_RULES, UrlRule


def no_python(df):
    plan = df._jdf.queryExecution().executedPlan().toString()
    return not any(x in plan for x in ("Python", "Pandas", "Arrow"))


URLS = {
    "http://a.com/en/1": ("com/en/", "block"), "http://EXAMPLE.com/en/73": ("example.com/en/7", "allow"), "https://w.example.com/en/6": ("com/en/", "block"), "http://com/en/": ("com/en/", "block"),
    "http://xcom/en/": (None, "allow"), "http://a.com/EN/": (None, "allow"), "http://x.net/de/8": ("net/de/", "allow"), "http://x.example.net/de/80": ("example.net/de/8", "block"), "http://a.org/es/?q": ("org/es/", "block"),
    "http://a.org?/es/": (None, "allow"), "http://u@com/en/": (None, "allow"), "http://a.com:80/en/": (None, "allow"), "no scheme com/en/": (None, "allow"), "": (None, "allow"), None: (None, "allow"),
    "http://x.y/ads/1": (None, "block"), "http://x.y/loads/1": (None, "allow"), "http://x.y/a.exe": (None, "block"), "http://x.y/login/a/signup/": (None, "block"), "a://b://c.com/en/": (None, "allow"),
}


def test_urls(spark):
    rows = spark.createDataFrame([(i, u, "kept", "dropped") for i, u in enumerate(URLS)], "page_id int, url string, tier string, host string")
    out = url_filters.filter_urls(rows, LISTED_RULES + PATTERN_RULES)
    got = {r["url"]: (r["rule"], r["verdict"]) for r in out.collect()}
    assert got == URLS
    assert no_python(out) and out.where("tier <> 'kept'").isEmpty()
    parts = {r["url"]: (r["host"], r["path"]) for r in out.collect()}
    assert parts["http://EXAMPLE.com/en/73"] == ("example.com", "/en/73") and parts["http://a.org?/es/"] == ("a.org", "") and parts[None] == ("", "")
    assert url_filters.filter_urls(rows.limit(0), LISTED_RULES).count() == 0


def test_rule_tokens_and_index():
    assert UrlRule("||example.com/en/7", "allow").tokens == ["com", "en", "example"]
    assert UrlRule("*ads", "block").tokens == [] and UrlRule("^ads^", "block").tokens == ["ads"]


def test_rules_without_a_token_still_apply(spark):
    rows = spark.createDataFrame([("http://x.y/abc",), ("http://x.y/b",)], "url string")
    assert [r["verdict"] for r in url_filters.filter_urls(rows, (UrlRule("*ab*", "block"),)).collect()] == ["block", "allow"]


def test_text_counts(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet").select("doc_id", "text")
    c = quality_rules.text_counts(F.col("text"))
    rows = docs.select("text", c.alias("c")).collect()
    for r in rows:
        x = r["c"]
        assert (x["w"]["n_words"], x["w"]["word_chars"], x["n_symbols"], x["l"]["n_dup_lines"], x["w"]["n_repeat_words"]) == ref.text_counts(r["text"])
    odd = ["a " * 40, "a b c d e f g h " * 3 + "z", "x\n\nx\n \nx", " ".join("abcdefgh") + " q " + " ".join("abcdefgh"), None, ""]
    for t, r in zip(odd, spark.createDataFrame([(i, t) for i, t in enumerate(odd)], "i int, text string").select("i", c.alias("c")).orderBy("i").collect(), strict=True):
        x = r["c"]
        assert (x["w"]["n_words"], x["w"]["word_chars"], x["n_symbols"], x["l"]["n_dup_lines"], x["w"]["n_repeat_words"]) == ref.text_counts(t), t


@pytest.mark.parametrize("n,k,p", [(10, 0, 0.1), (1000, 2, 0.0075), (2213, 0, 0.003), (5000, 20, 0.0075), (100, 1, 0.3)])
def test_binomial_tail(spark, n, k, p):
    exact = sum(math.comb(n, j) * p**j * (1 - p) ** (n - j) for j in range(k + 1))
    got = spark.range(1).select(quality_rules.binomial_tail(F.lit(n), F.lit(k), p).alias("x")).first()["x"]
    assert got == pytest.approx(exact, rel=1e-9)


def test_thresholds_keep_their_promise(spark):
    """Good texts rarely have symbols, bad ones often do: a cut-off is certified with enough labels, none with few."""
    measures = [m for m in quality_rules.GRID if m != "symbol_share"]
    rows = spark.range(8000).select(F.col("id").alias("doc_id"), F.when(F.col("id") < 7900, "en").otherwise("xx").alias("stratum"), F.lit(False).alias("base_failed"), F.when(F.col("id") % 4 == 0, 0).otherwise(1).alias("quality"))
    rows = rows.withColumn("symbol_share", F.when(F.col("quality") == 0, 0.35).when(F.col("doc_id") % 1000 == 1, 0.35).otherwise(0.01)).withColumns({m: F.lit(0.0) for m in measures})
    cuts = {(r["stratum"], r["measure"]): r["cutoff"] for r in quality_rules.thresholds(rows).collect()}
    assert cuts == {("en", "symbol_share"): 0.3}


def test_quality_against_plain_rules(spark):
    """Verdicts with certified cut-offs, on the tables where some are."""
    sf = "/root/testdata/sf0.1"
    known = {}
    for r in spark.read.parquet(f"{sf}/labels.parquet").where("quality is not null").collect():
        known[r["doc_id"]] = min(r["quality"], known.get(r["doc_id"], 1))
    rows = [(r["doc_id"], r["text"], r["lang"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = {r["doc_id"] for r in quality_rules.query(spark, sf).where("kept").collect()}
    assert got == ref.quality_kept(rows, known) and len(got) < len(rows)


def test_quality_odd(odd, none, labels):
    out = quality_rules.filter_quality(odd, labels)
    assert out.columns == odd.columns and no_python(out)
    assert sorted(r["doc_id"] for r in out.collect()) == [1, 2, 2, 6]  # the others have under 20 words
    assert quality_rules.filter_quality(none, labels).count() == 0


def test_lines(spark, tiny, odd, odd_rows, none):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    out = line_dedup.dedup_lines(docs)
    assert no_python(out) and out.columns == [*docs.columns, "lines_removed"]
    want = ref.dedup_lines(sorted((r["doc_id"], r["text"]) for r in docs.collect()))
    assert {r["doc_id"]: r["text"] for r in out.collect()} == want
    longer = ref.dedup_lines(sorted((r["doc_id"], r["text"]) for r in docs.collect()), long_runs=True)
    assert {r["doc_id"]: r["text"] for r in line_dedup.query(spark, tiny).collect()} == longer != want
    got = line_dedup.dedup_lines(odd)
    assert got.count() == odd.count()
    texts = {r["doc_id"]: r["text"] for r in got.collect()}
    assert texts[3] is None and texts[4] == "" and texts[2] == "" and texts[1] == odd_rows[0][1]
    assert texts[8] == "x y\n\nz" and texts[7] == odd_rows[7][1]
    assert line_dedup.dedup_lines(none).count() == 0


def test_lines_join_by_shuffle(spark, odd, monkeypatch):
    few = {(r["doc_id"], r["text"]) for r in line_dedup.dedup_lines(odd).collect()}
    monkeypatch.setattr(line_dedup, "BROADCAST_BYTES", -1)
    assert {(r["doc_id"], r["text"]) for r in line_dedup.dedup_lines(odd).collect()} == few


def test_long_runs_of_one_and_two_lines(spark):
    line = lambda tag, n: " ".join(f"{tag}{i}" for i in range(n))
    long, half, other, short = line("l", 51), line("h", 30), line("o", 30), line("s", 50)
    rows = [(1, f"a a\n{long}\nb b\n{half}\n\n{other}\nc c\n{short}\nd d"), (2, f"e e\n{long}\nf f"), (3, f"g g\n{half}\n{other}\ni i"), (4, long), (5, f"{long}\nj j"), (6, f"k k\n{short}\nm m"), (7, f"n n\n{half}\nq q"), (8, f"{half}\n\n{other}")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = line_dedup.dedup_lines(docs, long_runs=True)
    assert no_python(got)
    want = {1: rows[0][1], 2: "e e\nf f", 3: "g g\ni i", 4: "", 5: "j j", 6: rows[5][1], 7: rows[6][1], 8: ""}
    assert {r["doc_id"]: r["text"] for r in got.collect()} == want
    assert {r["doc_id"]: r["lines_removed"] for r in got.collect()} == {1: 0, 2: 1, 3: 2, 4: 1, 5: 1, 6: 0, 7: 0, 8: 2}


def _mixed(docs):
    return [r.asDict() for r in mixing.mix(docs).collect()]


def test_mix(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet").withColumn("source", F.when(F.col("doc_id") % 7 == 0, None).otherwise(F.col("source")))
    out = _mixed(docs)
    assert len(out) == docs.count()
    sizes = {}
    for r in docs.collect():
        sizes[r["source"]] = sizes.get(r["source"], 0) + len(ref.words(r["text"]))
    want = ref.targets(sizes)
    for s in sizes:
        rows = [r for r in out if r["source"] == s]
        assert {r["source_size"] for r in rows} == {sizes[s]} and rows[0]["target"] == pytest.approx(want[s])
        assert sum(r["size"] for r in rows) == sizes[s]
        assert all(r["taken"] <= 2 * r["size"] and r["taken"] >= r["size"] * int(want[s] / sizes[s]) for r in rows)
        biggest = max(r["size"] for r in rows)
        assert abs(sum(r["taken"] for r in rows) - want[s]) <= biggest / 2 + 1
    assert sorted(map(str, out)) == sorted(map(str, _mixed(docs.repartition(7))))


def _walked(rows, rest):
    """Taken words of a walk in key order that takes what fits, and then of the document that comes nearest, if that is nearer."""
    gap, left = rest, []
    for r in sorted(rows, key=lambda r: (r["es_key"], r["row_hash"])):
        if 0 < r["size"] <= gap:
            gap -= r["size"]
        elif r["size"]:
            left.append(r["size"])
    off = min((abs(gap - n) for n in left), default=gap)
    return rest - gap, min(off, gap)


def test_mix_fills_past_a_long_document(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    keyed = docs.select("source", mixing.word_count(F.col("text")).alias("size"), F.xxhash64("doc_id", "text").alias("row_hash"), (-F.log(mixing.unit(F.col("doc_id"))) / mixing.quality_weight(F.col("text"))).alias("es_key")).collect()
    out, old = _mixed(docs), [r.asDict() for r in mixing.mix(docs, fill=False).collect()]
    miss = lambda rows, s: abs(sum(r["taken"] for r in rows if r["source"] == s) - next(r["target"] for r in rows if r["source"] == s))
    sources = {r["source"] for r in out}
    for s in sources:
        target, whole = next((r["target"], r["source_size"]) for r in out if r["source"] == s)
        rest = round(target - target // whole * whole)
        _, off = _walked([r for r in keyed if r["source"] == s], rest)
        assert miss(out, s) == pytest.approx(off, abs=0.51)
    assert max(miss(old, s) for s in sources) > 500 > max(miss(out, s) for s in sources)


def test_mix_counts_repeated_rows(spark):
    """Equal rows are taken one by one; a third of all rows may be equal."""
    words = lambda n, tag: " ".join([tag] * n)
    equal = [(1, words(7, "a"), "s")] * 101
    out = _mixed(spark.createDataFrame(equal, "doc_id long, text string, source string").repartition(5))
    assert sum(r["taken"] for r in out) in (1057, 1064) and out[0]["target"] == 1060.5 and {r["copies"] for r in out} == {1, 2}
    ten = spark.createDataFrame([(5, words(10, "b"), "s")] * 100, "doc_id long, text string, source string").repartition(7)
    assert sum(r["copies"] for r in _mixed(ten)) == 150 and mixing.apply_mix(ten).count() == 150
    rows = [(1, words(10, "a"), "s")] * 40 + [(i, words(3 + i % 11, "b"), "s") for i in range(2, 70)] + [(None, words(4, "c"), None)] * 9 + [(None, words(4, "d"), None)]
    docs = spark.createDataFrame([(*r, i) for i, r in enumerate(rows)], "doc_id long, text string, source string, uid int").repartition(6)
    out = _mixed(docs)
    for s in ("s", None):
        some = [r for r in out if r["source"] == s]
        assert abs(sum(r["taken"] for r in some) - some[0]["target"]) <= 2 and all(1 <= r["copies"] <= 2 for r in some)
    taken = mixing.apply_mix(docs)
    assert taken.columns == docs.columns and taken.count() == sum(r["copies"] for r in out)
    assert taken.groupBy("uid").count().agg(F.max("count"), F.count("*")).first() == (2, len(rows))


def test_mix_prefers_quality(spark):
    good, bad = "plain words here " * 5, "1# 2# 3# ## 5# " * 3
    docs = spark.range(2000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 2 == 0, good).otherwise(bad).alias("text"), F.lit("s").alias("source")).unionByName(spark.range(5000, 5300).select(F.col("id").alias("doc_id"), F.lit(good).alias("text"), F.lit("t").alias("source")))
    rows = [r for r in _mixed(docs) if r["source"] == "s"]
    once = [r for r in rows if r["copies"] == min(x["copies"] for x in rows) + 1]
    assert sum(r["key"] % 2 == 0 for r in once) > 0.6 * len(once)


def test_mix_odd(odd, none):
    rows = _mixed(odd)
    assert len(rows) == odd.count() and all(r["taken"] == 0 for r in rows if r["size"] == 0)
    out = mixing.apply_mix(odd)
    assert out.columns == odd.columns
    assert sum(len(ref.words(r["text"])) for r in out.collect()) == sum(r["taken"] for r in rows)
    assert mixing.mix(none).count() == 0 and mixing.apply_mix(none).count() == 0
