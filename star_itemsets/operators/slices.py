"""Mining a condensed fact of any size: slices of its rows as bitmaps of items, counted in tasks.

No task gets the whole condensed fact. A slice holds a bitmap for each item, over its rows; a row is in one section of the bitmaps for each binary
digit of its counter, so that a support is a sum over sections of 2^digit times the bits. Slices are of about SLICE_BYTES
whatever the number of items, and staged once. Sets grow depth first: the driver keeps a stack of prefixes with the items that may follow,
takes up to BATCH candidates at a time from its end, and every slice adds to their supports. Only candidates that reach
``minsup`` come back to the driver, and found sets are staged, BATCH at a time or a round's. Slices are small, and in small row groups: readers and Arrow take
several rows of a table at once.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from star_itemsets.sources.staging import bound_batches, stage, staged_path

SETS = "itemset array<int>, support bigint"
SLICE_BYTES, SLICE_ROWS, BATCH, AHEAD, BLOCK = 4_000_000, 2_000_000, 100_000, 5000, 1 << 18
GROUP_BYTES, TURNED_ROWS = 16 << 20, 1 << 14
_SLICE = "bits binary, ends array<long>, weights array<long>"
Prefix = tuple[tuple[int, ...], list[int]]  # a set, and the items behind its last that it may grow by


class _Sections:
    """Bitmaps of rows as they come, by binary digit of their counters."""

    def __init__(self, items: int):
        self.items, self.rows, self.parts = items, 0, {}

    def add(self, lists: pa.ListArray, cnt: np.ndarray) -> None:
        ends = lists.offsets.to_numpy().astype(np.int64)
        flat, row = lists.flatten().to_numpy().astype(np.int64), np.repeat(np.arange(len(cnt)), np.diff(ends))
        self.rows += len(cnt)
        for digit in range(int(cnt.max()).bit_length() if len(cnt) else 0):
            held = (cnt >> digit) & 1 == 1
            if held.any():
                place, of = np.cumsum(held) - 1, held[row]
                bits = np.zeros((self.items, -(-int(held.sum()) // 64) * 64), bool)
                bits[flat[of], place[row[of]]] = True
                self.parts.setdefault(digit, []).append(np.packbits(bits, axis=1))

    def add_words(self, columns: list[np.ndarray], widths: list[int]) -> None:
        """Rows that count once each, their items as the bits of longs, from columns for every dimension of as many items."""
        n, at, held = len(columns[0]), 0, []
        for width in widths:
            longs = np.stack(columns[at : at + -(-width // 64)], axis=1).astype("<i8", copy=False) if width else np.empty((n, 0), "<i8")
            held.append(np.unpackbits(longs.view(np.uint8), axis=1, count=width, bitorder="little"))
            at += -(-width // 64)
        bits = np.zeros((self.items, -(-n // 64) * 64), np.uint8)
        bits[:, :n] = np.concatenate(held, axis=1).T
        self.rows += n
        self.parts.setdefault(0, []).append(np.packbits(bits, axis=1))

    def told(self) -> pa.RecordBatch:
        digits = sorted(self.parts)
        sections = [np.concatenate(self.parts[d], axis=1) for d in digits]
        ends = np.cumsum([s.shape[1] // 8 for s in sections]).tolist()
        bits = np.concatenate(sections, axis=1).tobytes() if sections else b""
        self.rows, self.parts = 0, {}
        columns = [pa.array([bits], pa.binary()), pa.array([ends], pa.list_(pa.int64())), pa.array([[1 << d for d in digits]], pa.list_(pa.int64()))]
        return pa.RecordBatch.from_arrays(columns, names=["bits", "ends", "weights"])


def _most(items: int) -> int:
    return max(64, min(SLICE_ROWS, 8 * SLICE_BYTES // max(items, 1)))


def _staged(slices: DataFrame) -> DataFrame:
    return stage(slices, "slices", {"parquet.block.size": str(GROUP_BYTES)})


def sliced(rows: DataFrame, items: int) -> DataFrame:
    """One row a slice, staged, from rows (items, cnt) whose items are distinct numbers below ``items``."""
    most = _most(items)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made, step = _Sections(items), min(most, max(64, (1 << 25) // max(items, 1)))
        for batch in batches:
            for at in range(0, batch.num_rows, step):
                part = batch.slice(at, step)
                if made.rows and made.rows + part.num_rows > most:
                    yield made.told()
                made.add(pa.concat_arrays([part.column(0)]), part.column(1).to_numpy())
        if made.rows:
            yield made.told()

    return _staged(rows.select("items", "cnt").mapInArrow(run, _SLICE))


def sliced_words(rows: DataFrame, widths: list[int]) -> DataFrame:
    """The same from rows that count once each; ``rows`` has, for every dimension of so many items, these as the bits of longs."""
    items = sum(widths)
    most = _most(items)
    step = min(most, max(64, min(TURNED_ROWS, (1 << 25) // max(items, 1))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made, held, n = _Sections(items), [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, step):
                part = [c.to_numpy() for c in batch.slice(at, step).columns]
                held.append(part)
                n += len(part[0])
                while n >= step:  # batches may be small, and each turn of bits is padded
                    columns = [np.concatenate(c) for c in zip(*held, strict=True)]
                    if made.rows and made.rows + step > most:
                        yield made.told()
                    made.add_words([c[:step] for c in columns], widths)
                    held, n = [[c[step:] for c in columns]], n - step
        if n:
            made.add_words([np.concatenate(c) for c in zip(*held, strict=True)], widths)
        if made.rows:
            yield made.told()

    return _staged(rows.mapInArrow(run, _SLICE))


def slice_supports(bits: np.ndarray, starts: np.ndarray, weights: np.ndarray, prefixes: list[Prefix]) -> np.ndarray:
    """Supports, within a slice, of each prefix with each item it may grow by; ``bits`` has a row of words for each item."""
    words, out = bits.shape[1], []
    step = max(1, BLOCK // max(words, 1))
    for prefix, grow in prefixes:
        own = bits[prefix[0]] if prefix else None
        for i in prefix[1:]:
            own = own & bits[i]
        for at in range(0, len(grow), step):
            held = bits[grow[at : at + step]]
            count = np.bitwise_count(held if own is None else held & own)
            out.append(np.add.reduceat(count, starts, axis=1, dtype=np.int64) @ weights)
    return np.concatenate(out) if out else np.zeros(0, np.int64)


def _counted(slices: DataFrame, items: int, prefixes: list[Prefix], minsup: int) -> list[tuple[int, int]]:
    """(place, support) of the candidates that reach ``minsup``; every task adds its slices up first."""
    n = sum(len(grow) for _, grow in prefixes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros(n, np.int64)
        for batch in batches:
            for blob, ends, weights in zip(*(batch.column(c) for c in range(3)), strict=True):
                bits = np.frombuffer(blob.as_buffer(), np.uint64).reshape(items, -1)
                starts = np.array([0, *ends.as_py()[:-1]], np.int64)
                sums += slice_supports(bits, starts, np.array(weights.as_py(), np.int64), prefixes)
        hit = np.flatnonzero(sums)
        yield pa.RecordBatch.from_arrays([pa.array(hit, pa.int64()), pa.array(sums[hit], pa.int64())], names=["place", "support"])

    parts = 2 * slices.sparkSession.sparkContext.defaultParallelism  # a task's sums are as many as candidates, whatever it reads
    counts = slices.coalesce(parts).mapInArrow(run, "place long, support long").groupBy("place").agg(F.sum("support").alias("support"))
    table = counts.where(F.col("support") >= minsup).toArrow()
    order = np.argsort(table["place"].to_numpy())
    return list(zip(table["place"].to_numpy()[order].tolist(), table["support"].to_numpy()[order].tolist(), strict=True))


def _taken(stack: list[Prefix]) -> list[Prefix]:
    """Up to BATCH candidates from the stack's end, one prefix at least."""
    out, n = [], 0
    while stack and (not out or n + len(stack[-1][1]) <= BATCH):
        out.append(stack.pop())
        n += len(out[-1][1])
    return out


def _grown(prefix: Prefix, alike: list[int]) -> list[Prefix]:
    """The prefix with each item it may grow by, where that may grow too."""
    before, found = prefix
    out = [((*before, e), [x for x in found[n + 1 :] if alike[x] != alike[e]]) for n, e in enumerate(found)]
    return [x for x in out if x[1]]


def _ahead(prefixes: list[Prefix], alike: list[int], most: int) -> tuple[list[Prefix], int]:
    """With the prefixes those that they may become, as long as there are up to ``most`` and BATCH candidates: each round reads all slices.
    Also the place of the first prefix whose own growth isn't among them."""
    out, level, last = list(prefixes), prefixes, 0
    n = sum(len(grow) for _, grow in out)
    while level:
        first = level[0][0] == ()
        level = [x for p in level for x in _grown(p, alike)]
        n += sum(len(grow) for _, grow in level)
        if n > min(most, BATCH):
            return out, last
        out, last = out + level, len(out)
        if first:
            return out, last
    return out, len(out)


def mine_in_slices(rows: DataFrame, items: int, minsup: int, max_len: int | None, alike: list[int], widths: list[int] | None = None) -> DataFrame:
    """(itemset, support) from rows (items, cnt), or with ``widths`` from those of ``sliced_words``. ``alike`` gives items that never occur
    together the same number."""
    spark = rows.sparkSession
    bound_batches(spark)
    path, written = staged_path(spark, "sets"), []
    slices = (sliced_words(rows, widths) if widths else sliced(rows, items)) if items else None
    stack: list[Prefix] = [((), list(range(items)))] if items else []
    ahead = 1 << 62  # single items are frequent, so that their pairs are candidates in any case
    sets, supports = [], []

    def told() -> None:
        if sets or not written:
            spark.createDataFrame(pa.table({"itemset": pa.array(sets, pa.list_(pa.int32())), "support": pa.array(supports, pa.int64())})).write.mode("append").parquet(path)
            written.append(len(sets))
        sets.clear()
        supports.clear()

    while stack:
        prefixes = _taken(stack)
        prefixes, last = _ahead(prefixes, alike, ahead if max_len is None or max_len > 1 else 0)
        ahead = AHEAD if max_len is None else 0
        candidates = [(p, e) for p, (_, grow) in enumerate(prefixes) for e in grow]
        hits: dict[int, list[int]] = {}
        for place, support in _counted(slices, items, prefixes, minsup):
            p, e = candidates[place]
            hits.setdefault(p, []).append(e)
            sets.append([*prefixes[p][0], e])
            supports.append(support)
        if len(sets) >= BATCH:
            told()
        for p, found in hits.items():
            before = prefixes[p][0]
            if p < last:
                continue  # what they grow into was counted with them
            if max_len is not None and len(before) + 2 > max_len:
                continue
            stack += _grown((before, found), alike)
    told()
    return spark.read.schema(SETS).parquet(path)
