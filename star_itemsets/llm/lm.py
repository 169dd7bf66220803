"""Language-model scoring: a log-bilinear model of two words of context, trained by noise-contrastive estimation.

Counts. Each batch of texts gives packed (word hash, count) rows for parts of the hash space; a part adds them up. So every
word of every training text is counted, whatever the vocabulary's size. The most frequent ``FREQUENT`` words go to all
tasks with their counts; what a text has besides travels packed to the parts that know its counts, and sums come back.

Model. The ``VOCABULARY`` most frequent tokens have vectors; the score of w after (w1, w2) is
r(w1) C1 t(w) + r(w2) C2 t(w) + b(w). Every partition trains from the same start on all its positions, in one pass, against noise from unigram
counts; parameters are averaged by number of positions. All other words
are one token of the model; within it they share its probability as (count + 1) / (all + kinds + 1).

Scoring is exact: exp of the score is a product of one factor in (w1, w) and one in (w2, w), so the normalisers of all contexts
together are one matrix product, and the table of scores is two.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.llm.common import bound_batches, stage
from star_itemsets.llm.text_hash import mix, slices, words

VOCABULARY, DIM, FREQUENT = 2048, 24, 200_000
NOISE, BATCH, STEP, START, SLICE = 64, 2048, 0.3, 0.001, 1000
SHARDS = 64
OTHER, END = 0, 1  # model tokens: all other words; the end of a text, also the context before its start


def held_out(key: str):
    return F.coalesce(F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % 7 == 2, F.lit(False))


def _pack(part: np.ndarray, *columns: np.ndarray) -> tuple[list, ...]:
    """The columns cut by part, as bytes."""
    order = np.argsort(part, kind="stable")
    part = part[order]
    cut = np.flatnonzero(np.append(True, part[1:] != part[:-1])) if len(part) else np.empty(0, np.int64)
    ends = np.append(cut[1:], len(part)) if len(cut) else cut
    return (part[cut].tolist(), *[[c[order][a:b].tobytes() for a, b in zip(cut, ends, strict=True)] for c in columns])


def _unpack(column: pa.ChunkedArray, kind) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), kind)


def word_counts(docs: DataFrame, parts: int) -> DataFrame:
    """(part, hashes, counts, total, kinds): counts of all words, packed and sorted, one row a part."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found, n = np.unique(words(batch.column(0))[0], return_counts=True)
            rows = _pack((found % np.uint64(parts)).astype(np.int64), found, n.astype("<u8"))
            yield pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int64()), *(pa.array(x, pa.binary()) for x in rows[1:])], names=["part", "hashes", "counts"])

    def add(table: pa.Table) -> pa.Table:
        found, at = np.unique(_unpack(table["hashes"], np.uint64), return_inverse=True)
        n = np.zeros(len(found), np.uint64)
        np.add.at(n, at, _unpack(table["counts"], np.uint64))
        return pa.table({"part": table["part"].slice(0, 1), "hashes": pa.array([found.tobytes()]), "counts": pa.array([n.tobytes()]), "total": pa.array([int(n.sum())]), "kinds": pa.array([len(found)])})

    packed = docs.select("text").mapInArrow(count, "part long, hashes binary, counts binary")
    return packed.groupBy("part").applyInArrow(add, "part long, hashes binary, counts binary, total long, kinds long")


def frequent_words(counts: DataFrame, most: int, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """About the ``most`` most frequent words and their counts, most frequent first. Every part gives its share."""
    share = most // parts + 1000

    def top(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for h, n in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                h, n = np.frombuffer(h, np.int64), np.frombuffer(n, np.int64)
                best = np.lexsort((h, -n))[:share]
                yield pa.RecordBatch.from_arrays([pa.array(h[best]), pa.array(n[best])], names=["hash", "n"])

    rows = counts.select("hashes", "counts").mapInArrow(top, "hash long, n long").orderBy(F.desc("n"), "hash").limit(most).toArrow()
    return rows["hash"].to_numpy().view(np.uint64).copy(), rows["n"].to_numpy().copy()


# --- model


class LogBilinear:
    def __init__(self, counts: np.ndarray, dim: int = DIM, seed: int = 5):
        rng, k = np.random.default_rng(seed), len(counts)
        self.noise = (counts + 1) / (counts + 1).sum()
        self.log_noise = np.log(self.noise).astype(np.float32)
        self.r = (rng.standard_normal((k, dim)) * 0.1).astype(np.float32)
        self.c = np.stack([np.eye(dim) * s for s in (0.5, 0.5)]).astype(np.float32)
        self.t = (rng.standard_normal((k, dim)) * 0.1).astype(np.float32)
        self.b = self.log_noise.copy()
        self.grown = [np.full_like(x, START) for x in (self.r, self.c, self.t, self.b)]

    def parameters(self) -> np.ndarray:
        return np.concatenate([x.ravel() for x in (self.r, self.c, self.t, self.b)]).astype(np.float32)

    def load(self, flat: np.ndarray) -> LogBilinear:
        r, c, t, self.b = np.split(flat, np.cumsum([self.r.size, self.c.size, self.t.size]))
        self.r, self.c, self.t = r.reshape(self.r.shape), c.reshape(self.c.shape), t.reshape(self.t.shape)
        return self

    def _move(self, i: int, x: np.ndarray, g: np.ndarray) -> None:
        self.grown[i] += g * g
        x -= STEP * g / np.sqrt(self.grown[i])

    def train(self, first: np.ndarray, second: np.ndarray, word: np.ndarray, rng: np.random.Generator) -> None:
        """One step of noise-contrastive estimation; the noise words are shared by the batch."""
        noise = rng.choice(len(self.b), NOISE, p=self.noise)
        r1, r2, tw, tn = self.r[first], self.r[second], self.t[word], self.t[noise]
        q = r1 @ self.c[0] + r2 @ self.c[1]
        shift = np.float32(np.log(NOISE))
        good = (q * tw).sum(1) + self.b[word] - self.log_noise[word] - shift
        bad = q @ tn.T + self.b[noise] - self.log_noise[noise] - shift
        dg = (-1 / (1 + np.exp(np.clip(good, -30, 30)))) / len(word)
        db = (1 / (1 + np.exp(np.clip(-bad, -30, 30)))) / len(word)
        dq = dg[:, None] * tw + db @ tn
        gr, gt, gb = np.zeros_like(self.r), np.zeros_like(self.t), np.zeros_like(self.b)
        np.add.at(gt, word, dg[:, None] * q)
        np.add.at(gt, noise, db.T @ q)
        np.add.at(gr, first, dq @ self.c[0].T)
        np.add.at(gr, second, dq @ self.c[1].T)
        np.add.at(gb, word, dg)
        np.add.at(gb, noise, db.sum(0))
        gc = np.stack([r1.T @ dq, r2.T @ dq])
        for i, (x, g) in enumerate(((self.r, gr), (self.c, gc), (self.t, gt), (self.b, gb))):
            self._move(i, x, g)

    def tables(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Scores of (w1, w) and, with the bias, of (w2, w); log normalisers of (w1, w2)."""
        one = (self.r @ self.c[0]) @ self.t.T
        two = (self.r @ self.c[1]) @ self.t.T + self.b
        top1, top2 = one.max(1, keepdims=True), two.max(1, keepdims=True)
        z = np.exp(one - top1) @ np.exp(two - top2).T
        return one, two, np.log(z) + top1 + top2.T


def _model_tokens(hashes: np.ndarray, bounds: np.ndarray, known: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Model tokens of all texts, each with its end; and the places of the ends."""
    n = len(bounds) - 1
    ends = bounds[1:] + np.arange(n)
    out = np.empty(len(hashes) + n, np.int32)
    inside = np.ones(len(out), bool)
    inside[ends] = False
    at = np.minimum(np.searchsorted(known, hashes), max(len(known) - 1, 0))
    out[inside] = np.where(known[at] == hashes, ids[at], OTHER) if len(known) else OTHER
    out[ends] = END
    return out, ends


def _contexts(tokens: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The tokens two and one before each; a text starts after two ends."""
    first, second = (np.concatenate([np.full(d, END, np.int32), tokens[:-d]]) if len(tokens) >= d else np.full(len(tokens), END, np.int32) for d in (2, 1))
    starts = np.append(0, ends[:-1] + 1)
    first[starts] = END
    after = starts[starts < ends] + 1
    first[after] = END
    return first, second


def train(docs: DataFrame, known: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Parameters averaged over partitions; ``counts`` by model token."""
    shared = docs.sparkSession.sparkContext.broadcast((known, ids, counts))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, ids, counts = shared.value
        model, rng, seen = LogBilinear(counts), np.random.default_rng(11), 0
        for batch in slices(batches, SLICE):
            hashes, bounds = words(batch.column(0))
            tokens, ends = _model_tokens(hashes, bounds, known, ids)
            first, second = _contexts(tokens, ends)
            take = rng.permutation(len(tokens))
            for at in range(0, len(take), BATCH):
                i = take[at : at + BATCH]
                model.train(first[i], second[i], tokens[i], rng)
            seen += len(take)
        if seen:
            shard = TaskContext.get().partitionId() % SHARDS**2
            yield pa.RecordBatch.from_arrays([pa.array([shard]), pa.array([seen]), pa.array([model.parameters().tobytes()])], names=["shard", "n", "mean"])

    def average(table: pa.Table) -> pa.Table:
        n = table["n"].to_numpy()
        mean = sum(np.frombuffer(s.as_py(), np.float32) * np.float64(w) for s, w in zip(table["mean"], n, strict=True)) / n.sum()
        return pa.table({"shard": pa.array([table["shard"][0].as_py() // SHARDS]), "n": pa.array([int(n.sum())]), "mean": pa.array([mean.astype(np.float32).tobytes()])})

    kinds = "shard long, n long, mean binary"
    local = docs.select("text").mapInArrow(run, kinds)
    for _ in range(3):  # a tree: no task meets more than SHARDS models, or partitions / SHARDS^2 at its leaves
        local = local.groupBy("shard").applyInArrow(average, kinds)
    rows = local.collect()
    return np.frombuffer(rows[0]["mean"], np.float32) if rows else LogBilinear(counts).parameters()


_SCORED = "uid long, key {}, held_out boolean, n_tokens long, n_known long, base double, model double, inside double, others long, tail binary, tail_n binary"


def score_texts(docs: DataFrame, key: str = "doc_id", text: str = "text", test=held_out) -> DataFrame:
    """One row a document: key, ``held_out``, ``n_tokens``, ``n_known``, ``train_tokens``, ``base_score``, ``score``.

    Learns from rows that ``test`` doesn't hold out. Null and empty texts are their end only; texts are read whole;
    repeated rows are scored alike. Without any row to learn from every token is unknown and the model is uniform.
    """
    bound_batches(docs.sparkSession)
    spark = docs.sparkSession
    docs = docs.select(F.col(key).alias("key"), F.col(text).alias("text"), test(key).alias("held_out"))
    learn = docs.where(~F.col("held_out"))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    counts = stage(word_counts(learn, parts), "counts")
    total, kinds = counts.agg(F.coalesce(F.sum("total"), F.lit(0)), F.coalesce(F.sum("kinds"), F.lit(0))).first()
    n_ends = learn.count()
    big_n, big_v = total + n_ends, kinds + (n_ends > 0)
    hashes, n = frequent_words(counts, FREQUENT, parts)
    top = hashes[: VOCABULARY - 2]
    order = np.argsort(top)
    known, ids = top[order], (order + 2).astype(np.int32)
    model_counts = np.concatenate([[total - n[: len(top)].sum(), n_ends], n[: len(top)]]).astype(np.int64)
    parameters = train(learn, known, ids, model_counts)
    order = np.argsort(hashes)
    other_kinds, other_total = kinds - len(top), int(model_counts[OTHER])
    shared = spark.sparkContext.broadcast((hashes[order], n[order], known, ids, model_counts, parameters, big_n, big_v, n_ends))
    base_log, inside_log = float(np.log10(big_n + big_v + 1)), float(np.log10(other_total + other_kinds + 1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        freq, freq_n, known, ids, model_counts, parameters, big_n, big_v, n_ends = shared.value
        one, two, z = LogBilinear(model_counts).load(parameters).tables()
        for batch in slices(batches, SLICE):
            h, bounds = words(batch.column(2))
            tokens, ends = _model_tokens(h, bounds, known, ids)
            first, second = _contexts(tokens, ends)
            score = (one[first, tokens] + two[second, tokens] - z[first, second]).astype(np.float64) / np.log(10)
            size = np.diff(bounds)
            owner = np.repeat(np.arange(len(size)), size)
            at = np.minimum(np.searchsorted(freq, h), max(len(freq) - 1, 0))
            hit = freq[at] == h if len(freq) else np.zeros(len(h), bool)
            count = np.where(hit, freq_n[at] if len(freq) else 0, 0)
            logs = np.log10(count + 1.0)
            inside = np.delete(tokens, ends) == OTHER
            per = lambda w, o=owner: np.bincount(o, w, len(size)).astype(np.float64)  # noqa: E731  of no words it would be whole numbers
            base = per(hit * (logs - base_log)) + np.log10(n_ends + 1) - base_log
            model = np.bincount(np.repeat(np.arange(len(size)), size + 1), score, len(size))
            # the other words: one entry for each word of a text
            rest = np.flatnonzero(~hit)
            rows = np.lexsort((h[rest], owner[rest]))
            rest_h, rest_o = h[rest][rows], owner[rest][rows]
            new = np.flatnonzero(np.append(True, (rest_h[1:] != rest_h[:-1]) | (rest_o[1:] != rest_o[:-1]))) if len(rest) else rest
            times = np.diff(np.append(new, len(rest))).astype("<u4")
            cut = np.searchsorted(rest_o[new], np.arange(len(size) + 1))
            tail = [rest_h[new[a:b]].tobytes() for a, b in zip(cut, cut[1:], strict=False)]
            tail_n = [times[a:b].tobytes() for a, b in zip(cut, cut[1:], strict=False)]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(3), batch.column(0), batch.column(1), pa.array(size + 1), pa.array(per(hit).astype(np.int64) + (n_ends > 0)), pa.array(base), pa.array(model),
                    pa.array(per(hit * inside * (logs - inside_log))), pa.array(per(~hit).astype(np.int64)), pa.array(tail, pa.binary()), pa.array(tail_n, pa.binary()),
                ],
                names=["uid", "key", "held_out", "n_tokens", "n_known", "base", "model", "inside", "others", "tail", "tail_n"],
            )

    schema = _SCORED.format(docs.schema["key"].dataType.simpleString())
    scored = stage(docs.select("key", "held_out", "text", F.monotonically_increasing_id().alias("uid")).mapInArrow(run, schema), "scored")
    rest = _tail(scored, counts, parts)
    x = scored.drop("tail", "tail_n").join(rest, "uid", "left")
    logs = F.coalesce("logs", F.lit(0.0))
    return x.select(
        F.col("key").alias(key), "held_out", "n_tokens", (F.col("n_known") + F.coalesce("found", F.lit(0))).alias("n_known"), F.lit(big_n).cast("long").alias("train_tokens"),
        (F.col("base") + logs - F.col("others") * base_log).alias("base_score"),
        (F.col("model") + F.col("inside") + logs - F.col("others") * inside_log).alias("score"),
    )


def _tail(scored: DataFrame, counts: DataFrame, parts: int) -> DataFrame:
    """(uid, logs, found): sums of log10(count + 1) over a text's words that aren't frequent, and how many are known."""

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h, n = (_unpack(batch.column(i), t) for i, t in ((1, np.uint64), (2, "<u4")))
            size = [len(x) // 8 for x in batch.column(1).to_pylist()]
            uid = np.repeat(batch.column(0).to_numpy(), size)
            rows = _pack((h % np.uint64(parts)).astype(np.int64), h, uid, n)
            yield pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int64()), *(pa.array(x, pa.binary()) for x in rows[1:])], names=["part", "h", "uid", "n"])

    def look(asked: pa.Table, told: pa.Table) -> pa.Table:
        h, uid, n = (_unpack(asked[c], t) for c, t in (("h", np.uint64), ("uid", np.int64), ("n", "<u4")))
        known, count = (_unpack(told[c], np.uint64) for c in ("hashes", "counts"))
        if not len(h) or not len(known):
            return pa.table({c: pa.array([], t) for c, t in (("part", pa.int64()), ("uid", pa.binary()), ("logs", pa.binary()), ("found", pa.binary()))})
        at = np.minimum(np.searchsorted(known, h), len(known) - 1)
        hit = known[at] == h
        uid, n, logs = uid[hit], n[hit].astype(np.float64), np.log10(count[at[hit]] + 1.0)
        who, i = np.unique(uid, return_inverse=True)
        rows = _pack(mix(who.astype(np.uint64)).astype(np.int64) % parts, who, *(np.bincount(i, x, len(who)).astype(np.float64) for x in (n * logs, n)))
        return pa.table({"part": pa.array(rows[0], pa.int64()), **{c: pa.array(x, pa.binary()) for c, x in zip(("uid", "logs", "found"), rows[1:], strict=True)}})

    def add(table: pa.Table) -> pa.Table:
        who, i = np.unique(_unpack(table["uid"], np.int64), return_inverse=True)
        sums = [np.bincount(i, _unpack(table[c], np.float64), len(who)) for c in ("logs", "found")]
        return pa.table({"uid": who, "logs": sums[0], "found": sums[1].astype(np.int64)})

    sent = scored.select("uid", "tail", "tail_n").mapInArrow(send, "part long, h binary, uid binary, n binary")
    looked = sent.groupBy("part").cogroup(counts.select("part", "hashes", "counts").groupBy("part")).applyInArrow(look, "part long, uid binary, logs binary, found binary")
    return looked.groupBy("part").applyInArrow(add, "uid long, logs double, found long")


def query(spark, sf_dir: str) -> DataFrame:
    return score_texts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


ORACLE_COLUMNS = ("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score")
