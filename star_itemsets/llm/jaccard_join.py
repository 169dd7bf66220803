"""Similarity join of texts on their sets of word n-grams by partition-and-enumerate signatures.

Sets of a and b elements with a Jaccard coefficient of at least ``LEAST`` differ in at most (a + b) / 9 elements (for
0.8). Sizes fall in bands. A band hashes the domain of n-grams into first-level parts, and each of these into
``SUBPARTS`` second-level parts; for every first-level part the subsets of its second-level parts that leave out one
are enumerated, and a signature is such a subset with all elements that the set has in it. A set signs for its own band
and, where larger partners may lie in the next band, for that.

A difference inside a first-level part leaves one of its subsets untouched, so it costs SUBPARTS - 1 signatures, and any further
one in the same first-level part one at most. Sets that differ in k elements hence share at least ``shared_at_least``
signatures, and each may leave out all but one of so many, if both sides choose by one order that depends on the
signature alone: half of these by their number of elements, since everybody shares the empty ones, and the others by how many
sets hold them, so a passage that many texts quote makes no candidates.

Texts that are equal (but for the case of A-Z) are one class from the start. Signatures travel packed, a few large rows for each task
and part of the hash space. Of a signature that more than ``LOCAL`` sets of a buffer hold only the least of them goes on to its part; its
holders are told apart. So no task meets more of them than there are buffers, however common a passage is.
What comes back are the holders of shared signatures as rows, few beside all signatures, and for each set two partners: the least
one that it meets, and the one that it meets most often. Verified, these pairs make most of the components.

Signatures inside one component need no look. In large groups of the others that are not left out, each set is first compared with
the one that is most like it. Of the pairs across the components that are left no rows are made: groups tell which sets are in such a
pair that sizes and bitmaps of hashed elements don't rule out, in blocks of about ``BLOCK`` sets a side. The sets that groups of one
largest component tell are then compared in tasks, exactly, which give links between components only. So rows grow with the
sets of a group; the m sets near a component of c are still held against its c sets inside tasks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from star_itemsets.llm.common import bound_batches, fresh, lower_ascii, sized, stage
from star_itemsets.llm.components import components
from star_itemsets.llm.text_hash import mix, slices, windows, words

NGRAM = 5
LEAST = (4, 5)  # 0.8 as a fraction
SUBPARTS = 3
LOCAL, LARGE, BLOCK, BITS = 8, 16, 1024, 1024
ELEMENTS = 1 << 20  # of a block of sets whose common elements are counted
FEW_BYTES = 4 << 20  # of signatures to be broadcast
PACKED, PART_CHARS = 400_000, 32_000_000  # signatures that a buffer holds; characters of text to a part of the hash space
_U = np.uint64


def shingles(texts: pa.Array, n: int = NGRAM) -> Iterator[np.ndarray]:
    """The sorted distinct n-gram hashes of each text."""
    hashes, bounds = words(texts)
    for i in range(len(bounds) - 1):
        yield np.unique(windows(hashes[bounds[i] : bounds[i + 1]], n))


# --- signatures


def differences(a: int, b: int) -> int:
    """Most elements that linked sets of these sizes can differ in."""
    num, den = LEAST
    return (a + b) * (den - num) // (den + num)


def band_of(size: int) -> int:
    return size.bit_length()


def first_parts(band: int) -> int:
    """Number of first-level parts of a band."""
    largest = (1 << band) - 1
    return (3 * (differences(largest, largest) + 1) + 4) // 5 + 1


def shared_at_least(parts: int, k: int) -> int:
    """Signatures common to sets that differ in k elements, which may lie anywhere."""
    return parts * SUBPARTS - (SUBPARTS - 1) * min(k, parts) - max(k - parts, 0)


def signatures(elements: np.ndarray, band: int, k: int) -> tuple[np.ndarray, int]:
    """The signatures of a set in ``band``, and how many of these it may still leave out.

    ``k``: how many elements a partner differs in at most. Half of what a set may leave out is left out here, those with the fewest
    elements, and further ones as long as they are empty.
    """
    parts = first_parts(band)
    n = parts * SUBPARTS
    at = ((elements >> _U(32)) * _U(n)) >> _U(32)
    first = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
    sums, counts = np.zeros(n, _U), np.zeros(n, np.int64)
    sums[at[first]] = np.add.reduceat(mix(elements), first)
    counts[at[first]] = np.diff(np.append(first, len(at)))
    sums, counts = sums.reshape(parts, SUBPARTS), counts.reshape(parts, SUBPARTS)
    name = mix(np.arange(n, dtype=_U) + _U(band << 40)).reshape(parts, SUBPARTS)
    sig = mix(sums.sum(1, keepdims=True, dtype=_U) - sums + name).ravel()  # without one second-level part each
    held = (counts.sum(1, keepdims=True) - counts).ravel()
    out = shared_at_least(parts, k) - 1
    drop = min(out, max(out // 2, int((held == 0).sum())))
    if not drop:
        return sig, out
    key = (np.minimum(held, 0xFFFF).astype(_U) << _U(48)) | (sig >> _U(16))
    return sig[np.argpartition(key, drop)[drop:]], out - drop


def schemes(size: int) -> list[tuple[int, int, bool]]:
    """(band, k, whether a guest there) for a set of this size."""
    num, den = LEAST
    band, most = band_of(size), size * den // num
    top = (1 << band) - 1
    out = [(band, differences(size, min(most, top)), False)]
    return out + [(band + 1, differences(size, most), True)] if most > top else out


# --- first pass


_PACKED = "part long, kind int, sigs binary, ids binary, times binary"
SIGNED, COMMON, HELD, SIZES, STARS = range(5)  # kinds of packed rows


def _small_sigs(sig: np.ndarray) -> bytes:
    """The lower six bytes of each; its part tells signatures apart further."""
    return sig.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()


def _whole_sigs(blob: bytes, part: int) -> np.ndarray:
    out = np.zeros((len(blob) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(blob, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel() ^ _U((part << 48) & 0xFFFFFFFFFFFFFFFF)


def _small_ids(ids: np.ndarray) -> bytes:
    """Four bytes each above the least, where they suffice."""
    low = int(ids.min())
    kind = "<u4" if int(ids.max()) - low < 1 << 32 else "<u8"
    return np.array([low], "<i8").tobytes() + (ids - low).astype(kind).tobytes()


def _whole_ids(blob: bytes, n: int) -> np.ndarray:
    rest = len(blob) - 8
    return np.frombuffer(blob, "<i8", 1)[0] + np.frombuffer(blob, "<u4" if rest == 4 * n else "<u8", offset=8).astype(np.int64)


def _dealt(kind: int, part: np.ndarray, *columns: np.ndarray) -> pa.RecordBatch:
    """The columns cut by part and packed; those of signatures and their owners in few bytes."""
    order = np.argsort(part, kind="stable")
    part, columns = part[order], [c[order] for c in columns]
    cut, size = _starts(part)
    pieces = [[c[a : a + n] for a, n in zip(cut, size, strict=True)] for c in columns]
    packs = [_small_sigs, _small_ids] if kind in (SIGNED, COMMON, HELD) else [np.ndarray.tobytes] * 3
    blobs = [pa.array([pack(x) for x in c], pa.binary()) for pack, c in zip(packs, pieces, strict=False)]
    blobs += [pa.nulls(len(cut), pa.binary())] * (3 - len(blobs))
    return pa.RecordBatch.from_arrays([pa.array(part[cut], pa.int64()), pa.array(np.full(len(cut), kind), pa.int32()), *blobs], names=["part", "kind", "sigs", "ids", "times"])


def _starts(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where runs of equal values begin, and their lengths."""
    first = np.flatnonzero(np.append(True, x[1:] != x[:-1])) if len(x) else np.empty(0, np.int64)
    return first, np.diff(np.append(first, len(x)))


def _sorted(sig: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Places of distinct (signature, owner) in order of signatures, a signature's hosts before its guests."""
    order = np.lexsort((own, own & 1, sig))
    sig, own = sig[order], own[order]
    return order[np.append(True, (sig[1:] != sig[:-1]) | (own[1:] != own[:-1]))] if len(sig) else order


def _counted(least: np.ndarray, ids: np.ndarray, times: np.ndarray) -> list[np.ndarray]:
    """Distinct pairs (least, id) with sums of ``times``."""
    order = np.lexsort((ids, least))
    least, ids, times = least[order], ids[order], times[order]
    if not len(ids):
        return [least, ids, times]
    first = np.flatnonzero(np.append(True, (least[1:] != least[:-1]) | (ids[1:] != ids[:-1])))
    return [least[first], ids[first], np.add.reduceat(times, first)]


def _stars(sig: np.ndarray, own: np.ndarray) -> list[np.ndarray]:
    """Pairs (least, id) of the owners of each signature, and in how many signatures; both come sorted by signature."""
    first, size = _starts(sig)
    ids = own >> 1
    least = np.repeat(np.minimum.reduceat(ids, first), size) if len(first) else ids
    return _counted(least, ids, np.ones(len(ids), np.int64))


def _packed_signatures(docs: DataFrame, parts: int) -> DataFrame:
    """(part, kind, sigs, ids, times): by part of the hash space signatures with owners (id * 2 + guest); the same for the least
    owner of each signature that is common in a buffer, whose owners are told as held; numbers of n-grams with ids; and pairs (least, id)
    of common signatures with the number of these."""

    def flush(sigs: list[np.ndarray], owners: list[tuple[int, int]], sizes: list[tuple[int, int]]) -> Iterator[pa.RecordBatch]:
        size_of, ids = np.array(sizes, np.int64).reshape(-1, 2).T
        yield _dealt(SIZES, ids % parts, size_of, ids)
        if not sigs:
            return
        own = np.repeat(np.array([o for o, _ in owners], np.int64), [c for _, c in owners])
        sig = np.concatenate(sigs)
        order = _sorted(sig, own)
        sig, own = sig[order], own[order]
        part = (mix(sig) % _U(parts)).astype(np.int64)
        first, size = _starts(sig)
        common = size > LOCAL
        if common.any():
            yield _dealt(COMMON, part[first[common]], sig[first[common]], own[first[common]])
            inside = np.repeat(common, size)
            yield _dealt(HELD, part[inside], sig[inside], own[inside])
            stars = _stars(sig[inside], own[inside])
            yield _dealt(STARS, stars[1] % parts, *stars)
            part, sig, own = part[~inside], sig[~inside], own[~inside]
        if len(sig):
            yield _dealt(SIGNED, part, sig, own)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sigs, owners, sizes, held = [], [], [], 0
        for batch in slices(batches):
            for i, s in zip(batch.column(0).to_pylist(), shingles(batch.column(1)), strict=True):
                sizes.append((len(s), i))
                held += 1
                if len(s):
                    for band, k, guest in schemes(len(s)):
                        sigs.append(signatures(s, band, k)[0])
                        owners.append((i * 2 + guest, len(sigs[-1])))
                        held += len(sigs[-1])
                if held > PACKED:
                    yield from flush(sigs, owners, sizes)
                    sigs, owners, sizes, held = [], [], [], 0
        if sizes:
            yield from flush(sigs, owners, sizes)

    return docs.select("id", "text").mapInArrow(run, _PACKED)


_GROUPED = "kind int, sigs binary, ids binary, times binary"


def _groups(table: pa.Table) -> pa.Table:
    """Of one part of the hash space: the owners of signatures that two or more hold, one of them a host; pairs (least, id) of these with
    the number of signatures; and sizes."""
    kinds, part = table["kind"].to_numpy(), table["part"][0].as_py()
    few = table.column("sigs").combine_chunks(), table.column("ids").combine_chunks()

    def owners(kind: int) -> list[np.ndarray]:
        at = np.flatnonzero(kinds == kind)
        sigs, ids = ([c[i].as_py() for i in at] for c in few)
        made = [_whole_ids(b, len(a) // 6) for a, b in zip(sigs, ids, strict=True)]
        return [_whole_sigs(b"".join(sigs), part), np.concatenate(made) if made else np.empty(0, np.int64)]

    def numbers(kind: int, n: int) -> list[np.ndarray]:
        rows = table.filter(pa.array(kinds == kind))
        return [np.frombuffer(b"".join(rows[c].to_pylist()), np.int64) for c in ("sigs", "ids", "times")[:n]]

    signed, common, held = (owners(k) for k in (SIGNED, COMMON, HELD))
    sig, own = (np.concatenate(x) for x in zip(signed, common, strict=True))
    told = np.repeat([False, True], [len(signed[0]), len(common[0])])  # these owners are held already
    order = _sorted(sig, own)
    sig, own, told = sig[order], own[order], told[order]
    first, size = _starts(sig)
    hosts = np.add.reduceat((own & 1 == 0).astype(np.int64), first) if len(first) else size
    shared = np.repeat((size > 1) & (hosts > 0), size)
    stars = [numbers(STARS, 3), _stars(sig[shared], own[shared])]
    found = {HELD: [np.concatenate(x) for x in zip(held, (sig[shared & ~told], own[shared & ~told]), strict=True)], SIZES: numbers(SIZES, 2), STARS: _counted(*(np.concatenate(x) for x in zip(*stars, strict=True)))}
    found = {k: [x.tobytes() for x in (*v, np.empty(0))[:3]] for k, v in found.items() if len(v[0])}
    columns = [pa.array([v[c] for v in found.values()], pa.binary()) for c in range(3)]
    return pa.table([pa.array(list(found), pa.int32()), *columns], names=["kind", "sigs", "ids", "times"])


def _unpacked(grouped: DataFrame, kind: int, **columns: str) -> DataFrame:
    """Rows of numbers from packed ones: new name = packed column."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(b"".join(c.to_pylist()), np.int64)) for c in batch.columns], names=list(columns))

    return grouped.where(F.col("kind") == kind).select(*columns.values()).mapInArrow(run, ", ".join(f"{c} long" for c in columns))


def _candidates(pairs: DataFrame) -> DataFrame:
    """(u, v) from (id, least, times): for each id the least set it meets, and the one of these that it meets most often."""
    told = pairs.where("least < id").groupBy("id", "least").agg(F.sum("times").alias("times"))
    best = told.groupBy("id").agg(F.array(F.min("least"), F.max_by("least", F.struct("times", -F.col("least")))).alias("u"))
    return best.select(F.explode(F.array_distinct("u")).alias("u"), F.col("id").alias("v"))


# --- comparing


def _bitmap(elements: np.ndarray) -> bytes:
    bits = np.zeros(BITS, bool)
    bits[(elements % _U(BITS)).astype(np.int64)] = True
    return np.packbits(bits).tobytes()


def _prints(docs: DataFrame) -> DataFrame:
    """(id, n, bits, outs): size of each set, a bitmap of hashed elements, and how many signatures it may leave out as a host and as a
    guest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = list(shingles(batch.column(1)))
            outs = [[signatures(s, band, k)[1] for band, k, _ in schemes(len(s))] if len(s) else [] for s in found]
            columns = [pa.array([len(s) for s in found], pa.int64()), pa.array([_bitmap(s) for s in found], pa.binary()), pa.array(outs, pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["id", "n", "bits", "outs"])

    return docs.select("id", "text").mapInArrow(run, "id long, n long, bits binary, outs array<int>")


def _elements(docs: DataFrame) -> DataFrame:
    """(id, elements): the packed elements."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([s.tobytes() for s in shingles(batch.column(1))], pa.binary())], names=["id", "elements"])

    return docs.select("id", "text").mapInArrow(run, "id long, elements binary")


def _at_most(x: np.ndarray, y: np.ndarray, nx: np.ndarray, ny: np.ndarray) -> np.ndarray:
    """How many elements pairs of sets of sizes ``nx`` and ``ny`` may have in common, by their bitmaps (rows of 64-bit numbers).

    Common elements hash to bits set on both sides; each further one shares its bit with another element of its own set. So their number is
    at most the common bits plus the lesser of the sets' elements in excess of their bits.
    """
    count = lambda b: np.bitwise_count(b).sum(-1, dtype=np.int64)
    return count(x & y) + np.minimum(nx - count(x), ny - count(y))


def _words(bits: pa.ChunkedArray | pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(bits.to_pylist()), np.uint64).reshape(-1, BITS // 64)


def _possible(members: DataFrame, sets: DataFrame, best_only: bool) -> DataFrame:
    """Of pairs of different components in each group (sig) of ``size`` rows that sizes and bitmaps don't rule out: with ``best_only`` for each
    set outside the group's largest component the pair (u, v) of highest bound; else no pairs but their sets, as (tag, id), where all
    that such a pair takes from a group get its largest component as tag.

    A group is cut into blocks, and two blocks at a time are compared; every set outside the larger component is held against the
    others, a row of bitmaps at a time. Two guests of a band need no look there.
    """
    num, den = LEAST
    x = _block_pairs(members.withColumn("blocks", F.ceil(F.col("size") / BLOCK).cast("int")), "sig", "own")
    x = x.join(sets.select(F.col("id").alias("set_id"), "n", "bits"), F.shiftright("own", 1) == F.col("set_id"))

    def compare(group: pa.Table) -> pa.Table:
        own, comp, n, block = (group[c].to_numpy() for c in ("own", "component", "n", "block"))
        across = group["lo"][0].as_py() != group["hi"][0].as_py()
        bits = _words(group["bits"])
        spare = n - np.bitwise_count(bits).sum(1, dtype=np.int64)
        kinds, count = np.unique(comp, return_counts=True)
        main = comp == kinds[count.argmax()]
        us, vs, may_link = [], [], np.zeros(len(own), bool)
        for i in np.flatnonzero(~main):
            look = (main | (own > own[i])) & (comp != comp[i]) & ((own & 1) + (own[i] & 1) < 2) & (num * np.maximum(n, n[i]) <= den * np.minimum(n, n[i]))
            j = np.flatnonzero(look & (block != block[i]) if across else look)
            most = np.bitwise_count(bits[j] & bits[i]).sum(1, dtype=np.int64) + np.minimum(spare[j], spare[i])
            may = (num + den) * most >= num * (n[j] + n[i])
            j, most = j[may], most[may]
            if best_only and len(j):
                us.append(own[i] >> 1)
                vs.append(own[j[np.argmax(most / (n[j] + n[i] - most + 1))]] >> 1)
            elif len(j):
                may_link[i] = may_link[j] = True
        if not best_only:
            ids = np.unique(own[may_link] >> 1)
            return pa.table({"tag": np.full(len(ids), kinds[count.argmax()], np.int64), "id": ids})
        u, v = np.array(us, np.int64), np.array(vs, np.int64)
        return pa.table({"u": np.minimum(u, v), "v": np.maximum(u, v)})

    found = x.drop("set_id").groupBy("sig", "lo", "hi").applyInArrow(compare, "u long, v long" if best_only else "tag long, id long")
    return (found.where("u <> v") if best_only else found).distinct()


def _block_pairs(rows: DataFrame, group: str, key: str) -> DataFrame:
    """The rows of each group dealt over its ``blocks`` by ``key``, a block beside each other one and itself as (lo, hi)."""
    x = rows.withColumn("block", F.pmod(F.xxhash64(key), F.col("blocks")).cast("int"))
    x = x.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return x.select(group, F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", key, "component")


def _links_inside(tagged: DataFrame, sets: DataFrame, component: DataFrame, docs: DataFrame) -> DataFrame:
    """(u, v): links that join all components which links between the (staged) sets of a tag join.

    Common elements are counted in tasks, where components are merged as links are found, so there are fewer rows than components. The
    sets of a tag are cut into blocks of about ELEMENTS elements, and two blocks at a time are compared. Only the texts of these sets are read.
    """
    num, den = LEAST
    ids = stage(tagged.select("id").distinct(), "ids")
    texts = stage(_elements(_only(docs, ids, "left_semi")), "elements")
    x = tagged.join(component, F.col("id") == F.col("vertex"), "left").select("tag", "id", F.coalesce("component", "id").alias("component"))
    n_of = sets.select(F.col("id").alias("set_id"), "n")
    cut = x.join(n_of, F.col("id") == F.col("set_id")).groupBy(F.col("tag").alias("of")).agg(F.ceil(F.sum("n") / ELEMENTS).cast("int").alias("blocks"))
    x = _block_pairs(x.join(cut, F.col("tag") == F.col("of")), "tag", "id")
    x = x.join(texts.withColumnRenamed("id", "text_id"), F.col("id") == F.col("text_id")).join(sets.select(F.col("id").alias("set_id"), "bits"), F.col("id") == F.col("set_id"))

    def compare(group: pa.Table) -> pa.Table:
        ids, comp, block = (group[c].to_numpy() for c in ("id", "component", "block"))
        across = group["lo"][0].as_py() != group["hi"][0].as_py()
        blobs = group["elements"].to_pylist()
        n, bits = np.array([len(b) // 8 for b in blobs], np.int64), _words(group["bits"])
        values, codes = np.unique(np.frombuffer(b"".join(blobs), _U), return_inverse=True)
        ends, held = np.cumsum(n), np.zeros(len(values), bool)
        comp, us, vs = comp.copy(), [], []
        kinds, count = np.unique(comp, return_counts=True)
        main = comp == kinds[count.argmax()]
        for i in np.flatnonzero(~main):
            look = (main | (ids > ids[i])) & (comp != comp[i]) & (num * np.maximum(n, n[i]) <= den * np.minimum(n, n[i]))
            j = np.flatnonzero(look & (block != block[i]) if across else look)
            j = j[(num + den) * _at_most(bits[j], bits[i], n[j], n[i]) >= num * (n[j] + n[i])]
            if not len(j):
                continue
            mine = codes[ends[i] - n[i] : ends[i]]
            held[mine] = True
            for at in j:
                if comp[at] != comp[i] and (num + den) * np.count_nonzero(held[codes[ends[at] - n[at] : ends[at]]]) >= num * (n[at] + n[i]):
                    us.append(ids[i])
                    vs.append(ids[at])
                    comp[comp == comp[i]] = comp[at]
            held[mine] = False
        u, v = np.array(us, np.int64), np.array(vs, np.int64)
        return pa.table({"u": np.minimum(u, v), "v": np.maximum(u, v)})

    x = x.select("tag", "lo", "hi", "block", "id", "component", "elements", "bits")
    return x.groupBy("tag", "lo", "hi").applyInArrow(compare, "u long, v long").distinct()


def _not_ruled_out(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (u, v) that sizes and bitmaps don't rule out."""
    num, den = LEAST
    side = lambda c, n, b: sets.select(F.col("id").alias(c), F.col("n").alias(n), F.col("bits").alias(b))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nx, ny = batch.column(2).to_numpy(), batch.column(4).to_numpy()
            most = _at_most(_words(batch.column(3)), _words(batch.column(5)), nx, ny)
            hit = pa.array(((num + den) * most >= num * (nx + ny)) & (num * np.maximum(nx, ny) <= den * np.minimum(nx, ny)))
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(hit), batch.column(1).filter(hit)], names=["u", "v"])

    x = pairs.join(side("v", "nv", "bv"), "v").join(side("u", "nu", "bu"), "u")
    return x.select("u", "v", "nu", "bu", "nv", "bv").mapInArrow(run, "u long, v long")


def _linked(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """The (staged) pairs (u, v) whose sets reach the least coefficient. Only their texts are read; the larger id's set comes first: it
    is in few pairs."""
    num, den = LEAST
    ids = stage(pairs.select(F.explode(F.array("u", "v")).alias("id")).distinct(), "ids")
    sets = stage(_elements(_only(docs, ids, "left_semi")), "elements")
    x = pairs.join(sets.select(F.col("id").alias("v"), F.col("elements").alias("y")), "v").join(sets.select(F.col("id").alias("u"), F.col("elements").alias("x")), "u")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            keep = []
            for a, b in zip(batch.column(2), batch.column(3), strict=True):
                a, b = np.frombuffer(a.as_buffer(), _U), np.frombuffer(b.as_buffer(), _U)
                both = np.concatenate([a, b])
                both.sort(kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                keep.append(den * common >= num * (len(a) + len(b) - common))
            hit = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(hit), batch.column(1).filter(hit)], names=["u", "v"])

    return x.select("u", "v", "x", "y").mapInArrow(run, "u long, v long").distinct()


# --- groups


def _rarest(held: DataFrame, sets: DataFrame, component: DataFrame) -> DataFrame:
    """(sig, own): holders when sets leave out the signatures that most sets hold of those that join components.

    A signature inside one component makes no group.
    """
    across = _with_component(held, component).groupBy("sig").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("holders")).where("lo <> hi")
    across = stage(across.select("sig", "holders"), "across")
    order = Window.partitionBy("own").orderBy(F.desc("holders"), "sig")
    ranked = held.join(sized(across, 16, FEW_BYTES), "sig").withColumn("place", F.row_number().over(order))
    may = sets.select(F.col("id").alias("set_id"), F.posexplode("outs").alias("guest", "out")).select((2 * F.col("set_id") + F.col("guest")).alias("own"), "out")
    return ranked.join(may, "own").where("place > out").select("sig", "own")


def _with_component(members: DataFrame, component: DataFrame) -> DataFrame:
    x = members.join(component, F.shiftright("own", 1) == F.col("vertex"), "left")
    return x.select("sig", "own", F.coalesce("component", F.shiftright("own", 1)).alias("component"))


def _open_groups(members: DataFrame) -> DataFrame:
    """Rows of the groups with more than one component and a host, with the group's size."""
    members = stage(members, "members")
    mixed = members.groupBy("sig").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("size"), F.min(F.col("own").bitwiseAND(1)).alias("guests")).where("lo <> hi and guests = 0")
    return members.join(sized(stage(mixed.select("sig", "size"), "mixed"), 16, FEW_BYTES), "sig")


def _distinct_groups(members: DataFrame) -> DataFrame:
    """(sig, own): of groups of up to LARGE rows that have the same members one."""
    lists = members.where(F.col("size") <= LARGE).groupBy("sig").agg(F.sort_array(F.collect_list("own")).alias("all")).select("all").distinct()
    return members.where(F.col("size") > LARGE).select("sig", "own").unionByName(lists.select(F.xxhash64("all").alias("sig"), F.explode("all").alias("own")))


# --- the join


def _only(docs: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """Semi or anti join on (staged) ids; they are broadcast if few."""
    return docs.join(sized(ids, 16), "id", how)


def _sizes(docs: DataFrame) -> DataFrame:
    """(a, b, n): number of n-grams of rows without a key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([len(s) for s in shingles(batch.column(2))], pa.int64())], names=["a", "b", "n"])

    return docs.select("a", "b", "text").mapInArrow(run, "a long, b long, n long")


def near_texts(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = NGRAM) -> DataFrame:
    """One row a document: key, ``n_shingles``, ``component_id``.

    The component is the least key reachable by links. Null and empty texts, and texts without a word, have no
    n-gram, link with nothing and are their own component, like any other text without a partner; a text of fewer words than n is
    one n-gram. Texts are read whole, whatever their length. Repeated rows and ties are one class. An empty table gives an empty
    one. Only the key and the text are read, so other columns may have any name. The key is a whole number below 2^62 and tells texts
    apart; a null key takes no part and has a null component.
    """
    if n != NGRAM:
        raise ValueError(f"n-grams of {NGRAM} words only")
    spark = docs.sparkSession
    bound_batches(spark)
    folded = lower_ascii(F.coalesce(F.col(text), F.lit("")))
    docs = docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text"), F.xxhash64(folded).alias("a"), F.xxhash64(F.lit("second"), folded).alias("b"))
    texts = stage(docs.select("id", "a", "b", F.length("text").alias("chars")), "texts")
    chars = texts.agg(F.coalesce(F.sum("chars"), F.lit(0))).first()[0]
    classes = stage(texts.where("id is not null").groupBy("a", "b").agg(F.min("id").alias("rep")), "classes")
    copies = stage(texts.join(classes, ["a", "b"]).where("id <> rep").select("id").distinct(), "copies")
    keyed = docs.where("id is not null").select("id", "text")
    reps = _only(keyed, copies, "left_anti")
    parts = max(4 * int(spark.conf.get("spark.sql.shuffle.partitions")), chars // PART_CHARS)
    grouped = stage(_packed_signatures(reps, parts).groupBy("part").applyInArrow(_groups, _GROUPED), "grouped")
    met = _unpacked(grouped, STARS, least="sigs", id="ids", times="times")
    met = stage(met.groupBy("id", "least").agg(F.sum("times").alias("times")), "met")
    sets = _prints(_only(keyed, stage(met.select("id").distinct(), "sharing"), "left_semi"))
    sets = stage(sets, "sets")
    if sets.count() > sets.select("id").distinct().count():  # rows that repeat a key
        sets = stage(sets.dropDuplicates(["id"]), "sets")
    tried = stage(_not_ruled_out(_candidates(met), sets), "first")
    links = stage(_linked(tried, keyed), "links")

    known = components(links)
    held = _unpacked(grouped, HELD, sig="sigs", own="ids")
    signed = stage(_open_groups(_with_component(_rarest(held, sets, known), known)), "signed")
    best = stage(_possible(signed.where(F.col("size") > LARGE), sets, best_only=True).join(tried, ["u", "v"], "left_anti"), "best")
    links = stage(links.unionByName(_linked(best, keyed)), "links")
    known = components(links)
    left = stage(_open_groups(_with_component(_distinct_groups(signed), known)), "left")
    tagged = stage(_possible(left, sets, best_only=False), "tagged")
    group = components(links.unionByName(_links_inside(tagged, sets, known, keyed)))
    n_of = _unpacked(grouped, SIZES, n="sigs", id="ids").groupBy("id").agg(F.max("n").alias("n"))
    told = classes.join(n_of, F.col("rep") == F.col("id")).join(group, F.col("rep") == F.col("vertex"), "left").select("a", "b", "n", F.coalesce("component", "rep").alias("component"))
    out = texts.where("id is not null").join(told, ["a", "b"])
    # each is its own component without a word: classes of such texts don't link
    component = F.when(F.col("n") > 0, F.col("component")).otherwise(F.col("id"))
    out = out.select(F.col("id").alias(key), F.col("n").alias("n_shingles"), component.alias("component_id"))
    unkeyed = _sizes(docs.where("id is null")).select(F.lit(None).cast("long").alias(key), F.col("n").alias("n_shingles"), F.lit(None).cast("long").alias("component_id"))
    return out.unionByName(unkeyed)


def one_of_each(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of ``docs`` whose key is its component's least, with the columns of ``docs``, whatever their names.

    Rows without a key stay, and so do null and empty texts, which link with nothing. Rows that repeat a kept key all stay; of equal texts
    under several keys the least stays. Texts are compared whole. An empty table gives an empty one.
    """
    (lost,) = fresh(docs, "lost")
    gone = stage(near_texts(docs, key, text).where(F.col("component_id") != F.col(key)).select(F.col(key).alias(lost)).distinct(), "gone")
    return docs.join(sized(gone, 16), F.col(key) == F.col(lost), "left_anti")


def query(spark, sf_dir: str) -> DataFrame:
    return near_texts(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


ORACLE = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, array_to_string(list_slice(w, i, i + 4), ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY 1),
o AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS o FROM g a JOIN g b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
p AS (SELECT a, b FROM o JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * o >= 80 * (x.n + y.n - o)),
e AS (SELECT a, b FROM p UNION ALL SELECT b, a FROM p),
c AS (WITH RECURSIVE t(v, c) AS (SELECT doc_id, doc_id FROM documents UNION SELECT e.b, t.c FROM t JOIN e ON e.a = t.v WHERE t.c < e.b) SELECT v, min(c) AS c FROM t GROUP BY v)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.c AS component_id FROM documents d JOIN c ON c.v = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id"""
