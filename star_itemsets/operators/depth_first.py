"""Mining a condensed fact of checked size inside tasks, depth first over all dimensions.

A node is an itemset with the condensed rows that hold it. Its reach in a later dimension is a vector of counts over that dimension's
classes; the reach summed over the classes of each item gives the supports of all sets one item larger at once, so no
candidate is generated that isn't counted and no row's items are read twice. Subtrees below the first items are dealt to
tasks, each of which gets the whole condensed fact; that is why its size is checked.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SETS = "itemset array<int>, support bigint"


class Side:
    """The classes of one dimension: which of them each row points at, and their items."""

    def __init__(self, keys: pa.ListArray):
        self.of_row, classes = _encoded(keys)
        self.n = len(classes)
        items = np.array([i for c in classes for i in c], np.int64)
        self.owner = np.repeat(np.arange(self.n), [len(c) for c in classes]) if self.n else np.empty(0, np.int64)
        self.known, self.at = np.unique(items, return_inverse=True)
        order = np.argsort(self.at, kind="stable")
        self.holders = np.split(self.owner[order], np.cumsum(np.bincount(self.at, minlength=len(self.known)))[:-1]) if len(items) else []

    def supports(self, rows: np.ndarray, cnt: np.ndarray) -> np.ndarray:
        """For each item the sum of ``cnt`` over the rows that hold it, by way of the reach."""
        reach = np.bincount(self.of_row[rows], cnt[rows], self.n)
        return np.bincount(self.at, reach[self.owner], len(self.known))

    def holding(self, item: int, rows: np.ndarray) -> np.ndarray:
        mask = np.zeros(self.n, bool)
        mask[self.holders[item]] = True
        return rows[mask[self.of_row[rows]]]


def _encoded(keys: pa.ListArray) -> tuple[np.ndarray, list[tuple[int, ...]]]:
    """The place of each key among the distinct ones, and these."""
    ends = keys.offsets.to_numpy().astype(np.int64)
    flat, ends = keys.flatten().to_numpy(zero_copy_only=False).astype(np.int64), ends - ends[0]
    blobs: dict[bytes, int] = {}
    # sums of random numbers tell nearly all keys apart; keys are then compared once for each such sum and row
    top = int(flat.max()) + 1 if len(flat) else 1
    sums = np.concatenate([[0], np.cumsum(np.random.default_rng(3).integers(1, 1 << 62, top)[flat])]) if len(flat) else np.zeros(1, np.int64)
    told, first, of_row = np.unique(sums[ends[1:]] - sums[ends[:-1]], return_index=True, return_inverse=True)
    size, start = np.diff(ends), ends[first][of_row]
    same = (size == size[first][of_row]).all() if len(size) else True
    if same and len(flat):
        inside = np.arange(len(flat)) - np.repeat(ends[:-1], size)
        same = (flat == flat[np.repeat(start, size) + inside]).all()
    if not same:
        of_row = np.array([blobs.setdefault(flat[a:b].tobytes(), len(blobs)) for a, b in zip(ends, ends[1:], strict=False)], np.int64)
        first = np.unique(of_row, return_index=True)[1]
    return of_row, [tuple(flat[ends[r] : ends[r + 1]].tolist()) for r in first]


def grown(sides: list[Side], cnt: np.ndarray, minsup: int, max_len: int | None, part: int = 0, parts: int = 1) -> Iterator[tuple[list[int], int]]:
    """(itemset, support) of the frequent sets whose first item is one of this part's."""

    def frequent(rows: np.ndarray, alive: tuple[int, ...], first: int, after: int) -> list[tuple[int, int, int]]:
        """(side, item's place, support) of items behind ``after`` that the rows hold often enough."""
        found = []
        for d in alive:
            sums = sides[d].supports(rows, cnt)
            hit = np.flatnonzero(sums >= minsup)
            hit = hit[sides[d].known[hit] > after] if d == first else hit
            found += [(d, int(i), round(sums[i])) for i in hit]
        return found

    every = tuple(range(len(sides)))
    first = frequent(np.arange(len(cnt)), every, 0, -1) if len(cnt) else []
    stack = [([], np.arange(len(cnt)), every, *x) for x in first[part::parts]]
    while stack:
        before, rows, alive, d, i, support = stack.pop()
        itemset = [*before, int(sides[d].known[i])]
        yield itemset, support
        if max_len is not None and len(itemset) >= max_len:
            continue
        rows = sides[d].holding(i, rows)
        found = frequent(rows, tuple(e for e in alive if e >= d), d, itemset[-1])
        below = tuple(sorted({e for e, _, _ in found}))  # a side without a frequent item here has none further down
        stack += [(itemset, rows, below, *x) for x in found]


def mine_depth_first(compact: DataFrame, sides: int, minsup: int, max_len: int | None, parts: int) -> DataFrame:
    """(itemset, support) from a condensed fact (k0, k1, ..., cnt) whose keys are arrays of items."""
    keys = [f"k{i}" for i in range(sides)]

    def mined(key: tuple, table: pa.Table) -> pa.Table:
        made = [Side(table[k].combine_chunks()) for k in keys]
        found = list(grown(made, table["cnt"].to_numpy().astype(np.float64), minsup, max_len, key[0].as_py(), parts))
        return pa.table({"itemset": pa.array([x for x, _ in found], pa.list_(pa.int32())), "support": pa.array([n for _, n in found], pa.int64())})

    dealt = compact.select(*keys, "cnt", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"))
    return dealt.repartitionByRange(parts, "part").groupBy("part").applyInArrow(mined, SETS)  # one part a task
