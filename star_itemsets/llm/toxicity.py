"""Toxicity by a weighted lexicon, matched by Aho-Corasick on folded text.

Folding maps homoglyphs, accents, full-width forms and digit substitutions to one plain letter each, drops invisible
characters and turns other punctuation into blanks. Lexicon entries are beginnings of folded words; their weights are
log odds between labelled toxic and other texts. Hits that are part of an exception phrase (an entry's word with the next
one, seen in SUPPORT harmless texts and in no toxic one) don't count. The sum of weights and its density by length give a score by a
logistic fit.

An entry is in at least one in a hundred of the toxic texts, so there are at most a hundred times as many candidates as a text has
beginnings of words, whatever the sample; counts of the candidates cover the whole sample of either class.

The lexicon is fitted on at most ``SAMPLE`` labelled rows of each class, chosen by a hash of the key; in the logistic fit the
rows of a class count for all labelled keys of that class, so the share of toxic texts is that of the labels. Scoring is one pass over
whole texts without a shuffle. Labels, language, source and key are no inputs of a score.
"""

from __future__ import annotations

import unicodedata
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.llm.common import bound_batches, stage

SAMPLE, SUPPORT, LEAST_SHARE, LEAST_ODDS = 20_000, 4, 0.01, 1.8
SHORTEST, LONGEST = 4, 12
PREDICT = 0.3

#: Digits and signs written for letters; i, l and their look-alikes fold to i.
_SUBSTITUTES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "@": "a", "$": "s", "|": "i", "!": "i", "l": "i"}
#: Letters of other scripts that look like Latin ones.
_LOOKALIKES = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "х": "x", "у": "y", "і": "i", "ѕ": "s", "ј": "j", "к": "k", "м": "m", "т": "t", "н": "h", "в": "b", "ԁ": "d", "ӏ": "i", "ո": "n", "ս": "u",
    "α": "a", "ο": "o", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "γ": "y", "η": "n", "ω": "w", "ß": "ss", "ø": "o", "ł": "i", "đ": "d", "ı": "i",
}


def _folding() -> dict[int, str | None]:
    table: dict[int, str | None] = {}
    for cp in [*range(0x250), *range(0x1E00, 0x1F00), *range(0xFF01, 0xFF5F), *range(0x370, 0x530), 0x561, *range(0x1D400, 0x1D800)]:
        base = "".join(c for c in unicodedata.normalize("NFKD", chr(cp)).lower() if not unicodedata.combining(c))
        base = "".join(_LOOKALIKES.get(c, c) for c in base)
        plain = "".join(_SUBSTITUTES.get(c, c if c.isalnum() else " ") for c in base)
        if plain != chr(cp):
            table[cp] = plain
    for c, plain in _LOOKALIKES.items():
        table[ord(c)] = "".join(_SUBSTITUTES.get(x, x) for x in plain)
    table |= {cp: None for cp in (*range(0x300, 0x370), 0xAD, 0x200B, 0x200C, 0x200D, 0x2060, 0xFEFF)}
    table |= {cp: " " for cp in range(0x2010, 0x2070) if cp not in table}
    # a shout is no letter
    table[ord("!")] = " "
    return table


FOLD = _folding()


def fold(text: str) -> str:
    return f" {text.translate(FOLD)} "


def _beginnings(text: str) -> Counter:
    out: Counter = Counter()
    for w, n in Counter(fold(text).split()).items():
        for k in range(SHORTEST, min(len(w), LONGEST) + 1):
            out[w[:k]] += n
    return out


class Lexicon:
    """Entries with weights, exception phrases, and the coefficients of the score."""

    def __init__(self, weights: dict[str, float], exceptions: set[tuple[str, str]] = frozenset(), fit: tuple[float, ...] = (0.0, 0.0, 0.0)):
        self.weights, self.exceptions, self.fit = weights, exceptions, fit
        self._matcher = None

    def __getstate__(self):
        return {"weights": self.weights, "exceptions": self.exceptions, "fit": self.fit, "_matcher": None}

    def hits(self, folded: str) -> list[tuple[float, str, str]]:
        """Weight, word and following word of each hit; of entries that begin one word the longest counts."""
        if self._matcher is None:
            import ahocorasick

            self._matcher = ahocorasick.Automaton()
            for e, w in self.weights.items():
                self._matcher.add_word(f" {e}", (len(e), w))
            if self.weights:
                self._matcher.make_automaton()
        if not self.weights:
            return []
        found = {end - n: w for end, (n, w) in self._matcher.iter(folded)}  # by the blank before the word
        out = []
        for at, w in found.items():
            stop = folded.find(" ", at + 1)
            after = stop
            while after + 1 < len(folded) and folded[after + 1] == " ":
                after += 1
            out.append((w, folded[at + 1 : stop], folded[after + 1 : max(folded.find(" ", after + 1), after + 1)]))
        return out

    def features(self, text: str) -> tuple[float, float]:
        total = sum(w for w, word, then in self.hits(fold(text)) if (word, then) not in self.exceptions)
        return float(np.log1p(total)), total / (len(text) + 200) * 1000

    def score(self, x: np.ndarray) -> np.ndarray:
        a, b, c = self.fit
        return 1 / (1 + np.exp(-np.clip(a + b * x[:, 0] + c * np.log1p(x[:, 1]), -30, 30)))


def _selected(toxic: dict, harmless: dict, tested: int, docs: tuple[int, int], lengths: tuple[int, int]) -> dict[str, float]:
    """Beginnings of words whose rate in toxic texts is high, by information; none that begins another chosen one.

    ``toxic`` and ``harmless`` tell in how many texts candidates are, and how often. A likelihood ratio of document frequencies must
    exceed what the best of ``tested`` items reaches by chance.
    """
    by_chance, share = 2 * np.log(max(tested, 1)) + 6, docs[1] / sum(docs)

    def ratio(p: str) -> float:
        t, c = toxic[p][0], harmless.get(p, (0, 0))[0]
        return 2 * (t * np.log(t / ((t + c) * share)) + (c * np.log(c / ((t + c) * (1 - share))) if c else 0.0))

    rate = lambda n, length: (n + 0.5) / (length + 1)
    odds = {p: float(np.log(rate(n, lengths[1]) / rate(harmless.get(p, (0, 0))[1], lengths[0]))) for p, (_, n) in toxic.items()}
    good = [p for p in odds if odds[p] >= LEAST_ODDS and ratio(p) >= by_chance]
    kept: dict[str, float] = {}
    above: set[str] = set()
    for p in sorted(good, key=lambda p: (-toxic[p][1] * odds[p], -len(p), p)):
        if p not in above and not any(p[:k] in kept for k in range(SHORTEST, len(p))):
            kept[p] = odds[p]
            above.update(p[:k] for k in range(SHORTEST, len(p) + 1))
    return kept


def _logistic(x: np.ndarray, y: np.ndarray, times: np.ndarray, ridge: float = 1e-3, steps: int = 50) -> tuple[float, ...]:
    """Coefficients of a fit where row i counts ``times[i]`` times."""
    x = np.column_stack([np.ones(len(x)), x[:, 0], np.log1p(x[:, 1])])
    w = np.zeros(3)
    for _ in range(steps):  # Newton
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = (x * (times * p * (1 - p))[:, None]).T @ x / times.sum() + ridge * np.eye(3)
        step = np.linalg.solve(h, x.T @ (times * (p - y)) / times.sum() + ridge * w)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return tuple(map(float, w))


def _counts(rows: DataFrame, of) -> DataFrame:
    """(item, n, times): for each item of ``of(text)`` in how many texts it is, and how often."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, times = Counter(), Counter()
            for t in batch.column(0).to_pylist():
                found = of(t or "")
                times.update(found)
                n.update(found.keys())
            yield pa.RecordBatch.from_arrays([pa.array(list(n), pa.string()), pa.array(list(n.values()), pa.int64()), pa.array([times[i] for i in n], pa.int64())], names=["item", "n", "times"])

    return rows.select("text").mapInArrow(run, "item string, n long, times long").groupBy("item").agg(F.sum("n").alias("n"), F.sum("times").alias("times"))


def _collected(counts: DataFrame) -> dict[str, tuple[int, int]]:
    return {r["item"]: (r["n"], r["times"]) for r in counts.collect()}


def _spread(rows: DataFrame) -> DataFrame:
    """Staged rows dealt to 16 tasks one by one, so that repeated texts don't meet."""
    return rows.withColumn("row", F.monotonically_increasing_id()).repartition(16, "row").drop("row")


def fit_lexicon(labelled: DataFrame, times: tuple[float, float] = (1.0, 1.0)) -> Lexicon:
    """From rows (text, toxic), a bounded sample; a row of class y stands for ``times[y]`` labelled ones. Without a toxic row or without another the lexicon is empty and scores are low."""
    bound_batches(labelled.sparkSession)
    pick = {y: stage(_spread(labelled.where(F.col("toxic") == y).select("text")), "sample") for y in (0, 1)}
    size = {y: rows.agg(F.count("*"), F.coalesce(F.sum(F.length("text")), F.lit(0))).first() for y, rows in pick.items()}
    if not size[0][0] or not size[1][0]:
        return Lexicon({}, frozenset(), (-4.0, 0.0, 0.0))
    supported = stage(_counts(pick[1], _beginnings).where(F.col("n") >= SUPPORT), "beginnings")
    toxic = _collected(supported.where(F.col("n") >= LEAST_SHARE * size[1][0]))
    harmless = _collected(_counts(pick[0], lambda t: Counter({p: n for p, n in _beginnings(t).items() if p in toxic})))
    lexicon = Lexicon(_selected(toxic, harmless, supported.count(), (size[0][0], size[1][0]), (size[0][1], size[1][1])))
    phrases = [_counts(pick[y], lambda t: Counter(f"{w} {then}" for _, w, then in lexicon.hits(fold(t)) if then)) for y in (0, 1)]
    excused = phrases[0].where(F.col("n") >= SUPPORT).join(phrases[1], "item", "left_anti")
    exceptions = frozenset(tuple(p.split(" ")) for p in _collected(excused))
    lexicon = Lexicon(lexicon.weights, exceptions)

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [lexicon.features(t or "") for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in x], pa.float64()), pa.array([b for _, b in x], pa.float64())], names=["a", "b"])

    x = {y: rows.mapInArrow(measure, "a double, b double").toArrow() for y, rows in pick.items()}
    data = np.concatenate([np.column_stack([t["a"].to_numpy(), t["b"].to_numpy()]) for t in (x[0], x[1])])
    y = np.repeat([0.0, 1.0], [len(x[0]), len(x[1])])
    order = np.lexsort((data[:, 1], data[:, 0], y))
    return Lexicon(lexicon.weights, exceptions, _logistic(data[order], y[order], np.array(times)[y[order].astype(int)]))


def score_texts(docs: DataFrame, lexicon: Lexicon, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, score, predicted) for each row.

    Null and empty texts get the score of a text without a hit; texts are read whole; repeated rows and ties are scored alike; an empty
    table gives an empty one. Only the key, null or not, and the text are read, so other columns may have any name.
    """
    bound_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex = shared.value
        for batch in batches:
            x = np.array([lex.features(t.as_py() or "") for t in batch.column(1)]).reshape(-1, 2)
            s = lex.score(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array((s >= PREDICT).astype(np.int32))], names=[key, "score", "predicted"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(key, text).mapInArrow(run, f"`{key}` {kind}, score double, predicted int")


def held_out(key: str):
    return F.coalesce(F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % 4 == 2, F.lit(False))


def learned(docs: DataFrame, labels: DataFrame, key: str = "doc_id", test=held_out) -> Lexicon:
    """A lexicon from the labelled rows that ``test`` doesn't hold out; of several labels of a key the highest counts.

    Null keys and null labels take no part. Without labels of both classes the lexicon is empty.
    """
    known = labels.where(F.col(key).isNotNull() & F.col("toxic").isNotNull() & ~test(key)).groupBy(key).agg(F.max("toxic").alias("toxic"))
    counted = {r["toxic"]: r["count"] for r in known.groupBy("toxic").count().collect()}
    chosen = [known.where(F.col("toxic") == y).orderBy(F.xxhash64(key), key).limit(SAMPLE) for y in (0, 1)]
    # at most 2 x SAMPLE short rows, so texts need no shuffle
    chosen = F.broadcast(stage(chosen[0].unionByName(chosen[1]), "chosen"))
    times = tuple(max(1.0, counted.get(y, 0) / SAMPLE) for y in (0, 1))
    return fit_lexicon(stage(docs.select(key, "text").join(chosen, key).select("text", "toxic"), "labelled"), times)


def query(spark, sf_dir: str) -> DataFrame:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    out = score_texts(docs, learned(docs, labels))
    return out.select("doc_id", held_out("doc_id").alias("held_out"), "score", "predicted")
