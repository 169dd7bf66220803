"""Embedding near-dedup with spherical-cap filters from a structured random product code.

Unit vectors are rotated at random and cut into two blocks; each block has ``words`` random unit code words, and every
pair of them is a filter direction. A vector is *stored* under its best direction and *asks* at all directions whose
inner product with it exceeds ``cap`` (list decoding: block words that can't reach the threshold with any partner
are skipped). Stored and asking vectors that meet under a direction of one label and dimension are compared exactly in
double precision. A pair is found if either asks where the other is stored; a pair that is found both ways is counted
once.

Code words follow the number of vectors of a label: ``WORDS`` for up to ``ROWS_OF_WORDS``, twice as many for each four times as
many vectors, so that a direction stores about as many at any size; the cap rises with the inner product of a vector with its best direction.

What travels are ids and vectors as they came, in 32 bits where they came so. Of a label with at most ``TOGETHER`` vectors each travels
once and directions are joined inside a task; of a larger one a vector travels to every direction where it is stored or asks.
Equal vectors are one class from the start. Rows that meet are cut into a grid of blocks of at most ``block`` stored and
``block`` asking vectors, so a group with a third of all rows becomes many tasks; a block gives link counts and a spanning
forest of its links, never pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from star_itemsets.llm.common import bound_batches, sized, stage
from star_itemsets.llm.components import components

WORDS, CAP, SEED = 32, 0.2, 20240229
ROWS_OF_WORDS, TOGETHER, BLOCK, CHUNK = 65_536, 32_768, 8192, 256


def words_for(rows: int) -> int:
    words = WORDS
    while rows > ROWS_OF_WORDS * (words // WORDS) ** 2:
        words *= 2
    return words


def cap_for(words: int, dim: int) -> float:
    """CAP for WORDS code words, and higher by what a better best direction adds to a linked vector's inner product with it."""
    top = lambda w: np.sqrt(2 * np.log(w)) - (np.log(np.log(w)) + np.log(4 * np.pi)) / (2 * np.sqrt(2 * np.log(w)))  # noqa: E731  largest of w normal numbers
    return CAP + 0.93 * float(top(words) - top(WORDS)) * np.sqrt(2 / max(dim, 2))


class ProductCode:
    """Directions for vectors of one dimension."""

    def __init__(self, dim: int, words: int, seed: int = SEED):
        rng = np.random.default_rng([seed, dim, words])
        self.rotation = np.linalg.qr(rng.standard_normal((dim, dim)))[0]
        self.cut = max(1, dim // 2)
        sizes = [self.cut, dim - self.cut]
        self.blocks = [b / np.maximum(np.linalg.norm(b, axis=1, keepdims=True), 1e-300) for b in (rng.standard_normal((words, s)) for s in sizes)]
        self.words = words

    def scores(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        turned = unit @ self.rotation
        return turned[:, : self.cut] @ self.blocks[0].T, turned[:, self.cut :] @ self.blocks[1].T

    def decode(self, unit: np.ndarray, cap: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Best direction of each row; rows and directions of all that exceed ``cap``, the best always among them."""
        first, second = self.scores(unit)
        best = first.argmax(1) * self.words + second.argmax(1)
        need = cap * np.sqrt(2)
        row, i = np.nonzero(first >= need - second.max(1, keepdims=True))
        hit, j = np.nonzero(second[row] >= (need - first[row, i])[:, None])
        rows, found = row[hit], i[hit] * self.words + j
        weak = np.setdiff1d(np.arange(len(unit)), rows)
        rows, found = np.concatenate([rows, weak]), np.concatenate([found, best[weak]])
        order = np.argsort(rows, kind="stable")
        return best, rows[order], found[order]


_CODES: dict[tuple[int, int], ProductCode] = {}


def _code(dim: int, words: int) -> ProductCode:
    if (dim, words) not in _CODES:
        _CODES[dim, words] = ProductCode(dim, words)
    return _CODES[dim, words]


def _unit(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _decoded(unit: np.ndarray, words: int, cap: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best direction of each row; rows and directions of all asked at."""
    best, rows, found = [], [], []
    for at in range(0, len(unit), 1024):
        b, r, f = _code(unit.shape[1], words).decode(unit[at : at + 1024], cap)
        best.append(b)
        rows.append(r + at)
        found.append(f)
    return tuple(np.concatenate(x) if x else np.empty(0, np.int64) for x in (best, rows, found))


def _directions(classes: DataFrame, cap: float | None) -> DataFrame:
    """(cid, direction, stored): where the vectors of large labels are stored or ask. ``classes`` have ``words``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims, words = np.array([len(v) for v in batch.column(1)], np.int64), batch.column(2).to_numpy()
            for dim, w in {*zip(dims.tolist(), words.tolist(), strict=True)}:
                part = batch.filter(pa.array((dims == dim) & (words == w)))
                flat = part.column(1).flatten().to_numpy(zero_copy_only=False).astype(np.float64)
                best, rows, found = _decoded(_unit(flat.reshape(-1, dim)), w, cap if cap is not None else cap_for(w, dim))
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(rows)), pa.array(found, pa.int32()), pa.array(found == best[rows])], names=["cid", "direction", "stored"])

    return classes.select("cid", "embedding", "words").mapInArrow(run, "cid long, direction int, stored boolean")


_LINKS = "cid long, links long, other long"
_NO_LINKS = ([], [], [])


class _Forest:
    """Least rows of components, as links come."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def link(self, x: np.ndarray, y: np.ndarray) -> None:
        while True:
            a, b = self.up[x], self.up[y]
            apart = a != b
            if not apart.any():
                return
            np.minimum.at(self.up, np.maximum(a, b)[apart], np.minimum(a, b)[apart])
            while (self.up[self.up] != self.up).any():
                self.up = self.up[self.up]


def _compare(least: float, cap: float | None):
    """For one block: link counts of its classes, and a spanning forest of its links."""

    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by("cid")
        one = lambda c: group[c][0].as_py()
        dim, words, only = one("dim"), one("words"), one("direction")
        cid, copies, stores, asks = (group[c].to_numpy() for c in ("cid", "copies", "stores", "asks"))
        if not stores.any() or not asks.any():
            return _links_table(*_NO_LINKS)
        unit = _unit(group["embedding"].combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim))
        best, rows, found = _decoded(unit, words, cap if cap is not None else cap_for(words, dim))
        asked = np.sort(rows * words**2 + found)
        here = asks[rows] if only < 0 else asks[rows] & (found == only)
        order = np.argsort(found[here], kind="stable")
        ask_rows, ask_at = rows[here][order], found[here][order]
        links, forest = np.zeros(len(cid), np.int64), _Forest(len(cid))
        for direction in np.unique(best[stores]) if only < 0 else [only]:
            s = np.flatnonzero(stores & (best == direction))
            a = ask_rows[np.searchsorted(ask_at, direction) : np.searchsorted(ask_at, direction, "right")]
            for at in range(0, len(s), CHUNK):
                part = s[at : at + CHUNK]
                i, j = np.nonzero(unit[part] @ unit[a].T >= least)
                i, j = part[i], a[j]
                i, j = i[i != j], j[i != j]
                if not len(i):
                    continue
                links += np.bincount(i, copies[j], len(cid)).astype(np.int64)
                # where the stored side asks at the other's own direction, the other counts this link itself
                key = i * words**2 + best[j]
                once = asked[np.minimum(np.searchsorted(asked, key), len(asked) - 1)] != key
                links += np.bincount(j[once], copies[i[once]], len(cid)).astype(np.int64)
                forest.link(i, j)
        hit = np.flatnonzero((links > 0) | (forest.up != np.arange(len(cid))))
        return _links_table(cid[hit], links[hit], cid[forest.up[hit]])

    return run


def _links_table(cid, links, other) -> pa.Table:
    return pa.table({"cid": pa.array(cid, pa.int64()), "links": pa.array(links, pa.int64()), "other": pa.array(other, pa.int64())})


def _gridded(rows: DataFrame, counts: DataFrame, by: list[str], block: int) -> DataFrame:
    """``rows`` (stores, asks, cid and others) dealt to a grid of blocks ``s`` by ``a``: a row that stores goes to every block of its
    ``s``, one that asks to every block of its ``a``."""
    part = lambda n: F.pmod(F.xxhash64("cid"), F.col(n)).cast("int")
    parts = lambda n: F.ceil(F.col(n) / block).cast("int")
    large = counts.select(*by, F.greatest(parts("n_stored"), F.lit(1)).alias("s_parts"), F.greatest(parts("n_asking"), F.lit(1)).alias("a_parts")).where("s_parts > 1 or a_parts > 1")
    x = rows.join(sized(stage(large, "large"), 40), by, "left").withColumns({n: F.coalesce(n, F.lit(1)) for n in ("s_parts", "a_parts")})
    x = x.withColumns({"s_own": part("s_parts"), "a_own": part("a_parts")})
    s_cells = F.transform(F.sequence(F.lit(0), F.col("a_parts") - 1), lambda a: F.struct(F.col("s_own").alias("s"), a.alias("a")))
    a_cells = F.transform(F.sequence(F.lit(0), F.col("s_parts") - 1), lambda s: F.struct(s.alias("s"), F.col("a_own").alias("a")))
    none = F.array().cast("array<struct<s:int,a:int>>")
    x = x.withColumn("cell", F.explode(F.array_union(F.when(F.col("stores"), s_cells).otherwise(none), F.when(F.col("asks"), a_cells).otherwise(none))))
    here: list[Column] = [(F.col("stores") & (F.col("cell.s") == F.col("s_own"))).alias("stores"), (F.col("asks") & (F.col("cell.a") == F.col("a_own"))).alias("asks")]
    rest = [c for c in rows.columns if c not in ("stores", "asks")]
    return x.select(*rest, *here, F.col("cell.s").alias("s"), F.col("cell.a").alias("a"))


def near_vectors(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", label: str = "label", least: float = 0.93, words: int | None = None, cap: float | None = None, block: int = BLOCK, together: int = TOGETHER) -> DataFrame:
    """One row a vector: key, ``n_links``, ``component_id``, ``kept``.

    Vectors of one label link at a cosine of ``least`` or more. Vectors that are null, empty, zero or hold a null or
    non-finite component, and those without a label, link with nothing; so do vectors of unequal dimensions.
    Repeated rows link with each other; ties in the threshold link. An empty table gives an empty one. The key is a whole number; rows
    of one key are one vertex, and a row without a key has no component. Only the three columns are read, so others may have any name.
    """
    bound_batches(vectors.sparkSession)
    ok = F.col(label).isNotNull() & (F.size(vector) > 0) & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(vector, lambda x: x != 0)
    rows = vectors.select(F.col(key).cast("long").alias("id"), F.col(label).alias("label"), F.col(vector).alias("embedding"), F.coalesce(ok, F.lit(False)).alias("ok"))
    rows = rows.withColumn("same", F.when(F.col("ok"), F.struct(F.xxhash64("label", "embedding").alias("a"), F.xxhash64(F.lit("second"), "label", "embedding").alias("b"))))
    # cid: a whole number for each class of equal vectors; the least id, with nulls last
    classes = rows.where("ok").groupBy("same").agg(F.min("id").alias("cid"), F.count("*").alias("copies"), F.first("label").alias("label"), F.first("embedding").alias("embedding"))
    classes = stage(classes.where("cid is not null").withColumn("dim", F.size("embedding")), "classes")
    sizes = stage(classes.groupBy("label", "dim").agg(F.count("*").alias("n")), "sizes")
    told = F.lit(words or words_for(1 << 62))
    for rows_ in () if words else [ROWS_OF_WORDS * 4**i for i in range(20)][::-1]:
        told = F.when(F.col("n") <= rows_, words_for(rows_)).otherwise(told)
    sizes = sizes.withColumn("words", told.cast("int"))
    met = classes.join(sized(sizes, 40), ["label", "dim"])
    used = ["label", "dim", "words", "direction", "cid", "copies", "embedding", "stores", "asks"]
    both, none = F.lit(True), F.lit(-1)
    small = met.where(F.col("n") <= together).withColumns({"direction": none, "stores": both, "asks": both}).select(*used)
    counts = sizes.where(F.col("n") <= together).select("label", "dim", none.alias("direction"), F.col("n").alias("n_stored"), F.col("n").alias("n_asking"))
    by = ["label", "dim", "direction"]
    dealt = _gridded(small, counts, by, block)
    large = met.where(F.col("n") > together)
    if not sizes.where(F.col("n") > together).isEmpty():
        at = stage(_directions(large, cap), "directions")
        wide = large.join(at, "cid").withColumns({"stores": F.col("stored"), "asks": both}).select(*used)
        counts = wide.groupBy(*by).agg(F.count_if("stores").alias("n_stored"), F.count("*").alias("n_asking"))
        dealt = dealt.unionByName(_gridded(wide, counts, by, block))
    found = stage(dealt.groupBy(*by, "s", "a").applyInArrow(_compare(least, cap), _LINKS), "links")
    links = found.groupBy("cid").agg(F.sum("links").alias("links"))
    group = components(found.where("cid <> other").select(F.col("cid").alias("u"), F.col("other").alias("v")))
    told = classes.select("same", "cid", "copies").join(links, "cid", "left").join(group, F.col("cid") == F.col("vertex"), "left")
    told = told.select("same", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "cid").alias("component"))
    out = rows.select("id", "same").join(told, "same", "left")
    return out.select(
        F.col("id").alias(key),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.when(F.col("id").isNotNull(), F.coalesce("component", "id")).alias("component_id"),
        F.coalesce(F.coalesce("component", "id") == F.col("id"), F.lit(False)).alias("kept"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    return near_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label"))


ORACLE = """
WITH v AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL),
n AS (SELECT * FROM v WHERE len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0),
p AS (SELECT a.vec_id AS a, b.vec_id AS b FROM n a JOIN n b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
r AS (WITH RECURSIVE t(v, c) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT p.b, t.c FROM t JOIN p ON p.a = t.v WHERE t.c < p.b) SELECT v, min(c) AS c FROM t GROUP BY v)
SELECT e.vec_id, (SELECT count(*) FROM p WHERE p.a = e.vec_id) AS n_links, r.c AS component_id, r.c = e.vec_id AS kept FROM embeddings e JOIN r ON r.v = e.vec_id"""
