"""Components, the n-gram Jaccard join, embedding near-dedup, and the pipeline."""

import hashlib

import numpy as np
import pyarrow as pa
import pytest
import reference as ref
from hypothesis import given, settings
from hypothesis import strategies as st

from star_itemsets.llm import bpe, embedding_dedup, jaccard_join, line_dedup, mixing
from star_itemsets.llm.components import components


def test_components(spark):
    rng = np.random.default_rng(2)
    edges = [(int(a), int(b)) for a, b in rng.integers(-30, 300, (260, 2))] + [(i, i + 1) for i in range(1000, 1060)] + [(2000, i) for i in range(2000, 2100)]
    got = {r["vertex"]: r["component"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    want = ref.components({v for e in edges for v in e}, edges)
    assert got == {v: c for v, c in want.items() if v in got} and all(c == v for v, c in want.items() if v not in got)
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


@settings(max_examples=150, deadline=None)
@given(st.integers(1, 60), st.integers(0, 15), st.integers(0, 15), st.integers(0, 1 << 30))
def test_linked_sets_share_a_signature(common, only_a, only_b, seed):
    rng = np.random.default_rng(seed)
    pool = np.unique(rng.integers(0, 1 << 63, common + only_a + only_b, np.uint64))
    a, b = np.sort(pool[: common + only_a]), np.sort(np.concatenate([pool[:common], pool[common + only_a :]]))
    o = len(np.intersect1d(a, b))
    if 100 * o < 80 * (len(a) + len(b) - o):
        return
    kept = []
    for s in (a, b):
        for band, k, guest in jaccard_join.schemes(len(s)):
            sigs, out = jaccard_join.signatures(s, band, k)
            order = sorted(sigs.tolist(), key=lambda x: (x * 0x9E3779B97F4A7C15 + seed) % (1 << 64))  # any order of signatures will do
            kept.append((s is a, guest, set(order[out:])))
    assert any(x & y for left, g, x in kept if left for right, h, y in kept if not right and not (g and h))


@settings(max_examples=300, deadline=None)
@given(st.integers(1, 40), st.integers(0, 90), st.integers(0, 1 << 30))
def test_fewest_common_signatures(parts, k, seed):
    """However k differences fall on second-level parts, as many subsets stay untouched as told."""
    touched = np.zeros((parts, jaccard_join.SUBPARTS), bool)
    rng = np.random.default_rng(seed)
    touched.ravel()[rng.choice(touched.size, min(k, touched.size), replace=False)] = True
    left = (touched.sum(1, keepdims=True) - touched == 0).sum()  # subsets that leave out one part and hold no touched one
    assert left >= jaccard_join.shared_at_least(parts, k)


def test_near_texts(spark, tiny, monkeypatch):
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{tiny}/documents.parquet").collect()}
    want = ref.near_components(texts)
    for local, block, packed in ((8, 1024, 400_000), (1, 3, 5000)):
        for name, value in (("LOCAL", local), ("BLOCK", block), ("PACKED", packed)):
            monkeypatch.setattr(jaccard_join, name, value)
        rows = jaccard_join.query(spark, tiny).collect()
        assert {r["doc_id"]: r["component_id"] for r in rows} == want
        assert {r["doc_id"]: r["n_shingles"] for r in rows} == {i: len(ref.shingle_set(t)) for i, t in texts.items()}


def test_near_texts_hot_passage(spark, monkeypatch):
    """Many texts quote one passage, others are near copies; only the copies link."""
    monkeypatch.setattr(jaccard_join, "LOCAL", 3)
    rng = np.random.default_rng(8)
    word = lambda: f"w{rng.integers(0, 10**9)}"
    passage = [word() for _ in range(40)]
    texts = {i: " ".join([*passage, *(word() for _ in range(int(rng.integers(20, 60))))]) for i in range(60)}
    base = [word() for _ in range(90)]
    for i in range(60, 100):
        w = list(base)
        for _ in range(int(rng.integers(1, 5))):
            w[int(rng.integers(0, len(w)))] = word()
        texts[i] = " ".join(w)
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in jaccard_join.near_texts(df).collect()}
    assert got == ref.near_components(texts)


def test_near_texts_beside_a_large_component(spark, monkeypatch):
    """Texts a little too far from many near copies cost rows by their number, not one for each copy."""
    rng = np.random.default_rng(4)
    word = lambda: f"w{rng.integers(0, 10**9)}"
    base = [word() for _ in range(300)]
    texts = {}
    for i in range(90):
        w = list(base)
        for at in rng.choice(60, 2, replace=False) * 5 if i < 60 else np.arange(7) * 7 + int(rng.integers(0, 250)):
            w[at] = word()
        texts[i] = " ".join(w)
    rows, stage = {}, jaccard_join.stage
    monkeypatch.setattr(jaccard_join, "stage", lambda df, name: rows.setdefault(name, []).append(out := stage(df, name)) or out)
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = ref.near_components(texts)
    for elements in (1 << 20, 4000):
        monkeypatch.setattr(jaccard_join, "ELEMENTS", elements, raising=False)
        rows.clear()
        assert {r["doc_id"]: r["component_id"] for r in jaccard_join.near_texts(df).collect()} == want
        assert len(set(want.values())) > 20
        assert all(sum(x.count() for x in rows.get(name, [])) <= 2 * len(texts) for name in ("more", "tagged"))


def test_near_texts_odd(odd, none):
    rows = jaccard_join.near_texts(odd).collect()
    assert len(rows) == odd.count()
    got = {(r["doc_id"], r["n_shingles"], r["component_id"]) for r in rows}
    assert {(1, 17, 1), (2, 17, 1), (3, 0, 3), (4, 0, 4), (5, 0, 5), (10, 1, 10), (None, 1, None)} <= got
    left = jaccard_join.one_of_each(odd)
    assert left.columns == odd.columns and sorted(str(r["doc_id"]) for r in left.collect()) == sorted(["1", "3", "4", "5", "6", "7", "8", "9", "10", "None"])
    assert jaccard_join.near_texts(none).count() == 0 and jaccard_join.one_of_each(none).count() == 0


def brute_vectors(rows, least=0.93):
    ok = {}
    for i, v, label in rows:
        if label is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v):
            ok[i] = (label, np.array(v, np.float64) / np.linalg.norm(np.array(v, np.float64)))
    ids, links, edges = list(ok), {i: 0 for i, _, _ in rows}, []
    for x, i in enumerate(ids):
        for j in ids[:x]:
            if ok[i][0] == ok[j][0] and len(ok[i][1]) == len(ok[j][1]) and ok[i][1] @ ok[j][1] >= least:
                edges.append((i, j))
                links[i] += 1
                links[j] += 1
    return {i: (links[i], c) for i, c in ref.components([i for i, _, _ in rows], edges).items()}


def vectors(seed=4):
    rng = np.random.default_rng(seed)
    rows = []
    for group in range(30):
        centre = rng.standard_normal(64)
        for _ in range(int(rng.integers(1, 9))):
            v = centre + rng.standard_normal(64) * rng.uniform(0.05, 0.35)
            rows.append((len(rows), [float(np.float32(x)) for x in v], group % 3))
    for v, label in ((rows[0][1], 0), (rows[0][1], 0), (rows[0][1], None), ([0.0] * 64, 0), (None, 0), ([], 0), ([float("nan")] * 64, 0), ([1.0, None], 0), ([float("inf")], 0), ([1.0], 0), ([2.0], 0), ([1.0, 0.0], 1), ([1.0, 0.01], 1)):
        rows.append((len(rows), v, label))
    return rows


@pytest.mark.parametrize("block,together,words", [(8192, 1000, None), (4, 1000, None), (4, 5, None), (8192, 0, 64)])
def test_near_vectors(spark, block, together, words):
    rows = vectors()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in embedding_dedup.near_vectors(df, block=block, together=together, words=words).collect()}
    want = brute_vectors(rows)
    found, all_ = sum(min(got[i][0], want[i][0]) for i in want), sum(n for n, _ in want.values())
    assert found >= 0.98 * all_ and all(got[i][0] <= want[i][0] for i in want)
    assert sum(got[i][1] == want[i][1] for i in want) >= 0.98 * len(want)


def test_code_words_follow_the_number_of_vectors():
    assert [embedding_dedup.words_for(n) for n in (1, 65_536, 65_537, 262_144, 262_145)] == [32, 32, 64, 64, 128]
    assert embedding_dedup.cap_for(32, 64) == embedding_dedup.CAP < embedding_dedup.cap_for(64, 64) < embedding_dedup.cap_for(128, 64) < 0.35
    rng = np.random.default_rng(1)
    for words in (32, 64, 128):  # a pair at the threshold is found in nearly all cases
        x = rng.standard_normal((3000, 64))
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        y = rng.standard_normal((3000, 64))
        y -= (y * x).sum(1, keepdims=True) * x
        y = 0.93 * x + np.sqrt(1 - 0.93**2) * y / np.linalg.norm(y, axis=1, keepdims=True)
        code, cap = embedding_dedup.ProductCode(64, words), embedding_dedup.cap_for(words, 64)
        (bx, rx, fx), (by, ry, fy) = code.decode(x, cap), code.decode(y, cap)
        found = np.isin(np.arange(3000), rx[fx == by[rx]]) | np.isin(np.arange(3000), ry[fy == bx[ry]])
        assert found.mean() > 0.985


def test_near_vectors_of_data_are_exact(spark, tiny):
    rows = [(r["vec_id"], r["embedding"], r["label"]) for r in spark.read.parquet(f"{tiny}/embeddings.parquet").collect()]
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in embedding_dedup.query(spark, tiny).collect()}
    assert got == brute_vectors(rows)
    empty = spark.read.parquet(f"{tiny}/embeddings.parquet").limit(0)
    assert embedding_dedup.near_vectors(empty).count() == 0


def test_pipeline(spark, tiny):
    """Each stage against its plain version on the stage's own input."""
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    steps = dict(corpus_pipeline.STAGES)
    columns = docs.columns
    kept = steps["quality"](spark, docs, tiny).cache()
    quality = {}
    for r in spark.read.parquet(f"{tiny}/labels.parquet").where("quality is not null").collect():
        quality[r["doc_id"]] = min(r["quality"], quality.get(r["doc_id"], 1))
    passed = ref.quality_kept([(r["doc_id"], r["text"], r["lang"]) for r in docs.collect()], quality)
    assert kept.columns == columns and {r["doc_id"] for r in kept.collect()} == passed and 0 < len(passed) < docs.count()
    lines = steps["lines"](spark, kept, tiny).cache()
    want = ref.dedup_lines(sorted((r["doc_id"], r["text"]) for r in kept.collect()), long_runs=True)
    assert lines.columns == columns and {r["doc_id"]: r["text"] for r in lines.collect()} == want
    assert lines.where("n_chars <> length(text)").isEmpty()
    single = steps["near_duplicates"](spark, lines, tiny).cache()
    assert {r["doc_id"] for r in single.collect()} == {i for i, c in ref.near_components(want).items() if i == c} and single.columns == columns
    mixed = steps["mixture"](spark, single, tiny).cache()
    plan = ref.mix_copies([(r["doc_id"], r["text"], r["source"]) for r in single.collect()])
    assert mixed.columns == columns and {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()} == {i: n for i, n in plan.items() if n}
    out = steps["token_ids"](spark, mixed, tiny).collect()
    c, texts = bpe.codec(bpe.public_vocabulary()), {r["doc_id"]: r["text"] for r in single.collect()}
    for r in out:
        assert r["ids_sha256"] == hashlib.sha256(np.array(c.encode(texts[r["doc_id"]]), "<u4").tobytes()).hexdigest()
    run = corpus_pipeline.run(spark, tiny).collect()
    assert sorted((r["doc_id"], r["ids_sha256"]) for r in run) == sorted((r["doc_id"], r["ids_sha256"]) for r in out)


def test_pipeline_odd(spark, odd, none, labels, tmp_path):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    mixed = [r for r in mixing.mix(odd).collect() for _ in range(r["copies"])]
    assert len(mixed) >= 9
    for docs in (odd, none):
        for name, step in corpus_pipeline.STAGES:
            out = step(spark, docs, str(tmp_path))
            rows = out.collect()
            assert out.columns == docs.columns or "ids" in out.columns
            assert len(rows) == (0 if docs is none else {"quality": 4, "lines": 12, "near_duplicates": 10, "mixture": len(mixed), "token_ids": 12}[name])


def test_shingles_of_arrow_slices():
    texts = pa.array(["zero", "a b c d e f", None, "A B C D E F"])
    whole = [s.tolist() for s in jaccard_join.shingles(texts)]
    assert [s.tolist() for s in jaccard_join.shingles(texts.slice(1))] == whole[1:] and whole[1] == whole[3] and whole[2] == []
    assert line_dedup.LINES == 3
