"""Byte-level BPE: exact encoding in linear time by backtracking over longest matches, and decoding by offsets.

A piece's encoding under the merge list is the one token sequence whose neighbours are all compatible: a pair is
compatible if merging its bytes alone gives back the same two tokens. So the encoder walks a piece with the longest
token at each place (from one Aho-Corasick scan), takes it if it is compatible with the token before, else tries the
next shorter prefix that is a token, and steps back from places that lead nowhere; each place is given up once
at most. Compatibility follows from the merge that made each token and is memoised.

Texts are cut into pieces by the vocabulary's published pattern; the ids of recent pieces are kept in a bounded memo.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from star_itemsets.llm.common import bound_batches

#: The pattern that cuts texts for this family of vocabularies.
PIECES = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
MEMO_PIECES, MEMO_LENGTH, MEMO_PAIRS = 150_000, 64, 200_000
_BORN_LAST = 1 << 40


def _byte_of_char() -> dict[str, int]:
    """The printable stand-in of each byte: itself where visible, else the next character from 256 on."""
    visible = {b for lo, hi in (("!", "~"), ("¡", "¬"), ("®", "ÿ")) for b in range(ord(lo), ord(hi) + 1)}
    hidden = [b for b in range(256) if b not in visible]
    return {chr(b): b for b in visible} | {chr(256 + i): b for i, b in enumerate(hidden)}


class BytePairCodec:
    """Codec for a tokenizers JSON file of kind byte-level BPE whose token ids rise in merge order."""

    def __init__(self, path: str):
        import ahocorasick
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, of = spec["model"], _byte_of_char()
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        raw = {token: bytes(of[c] for c in token) for token in model["vocab"] if token not in special}
        ids = {raw[t]: i for t, i in model["vocab"].items() if t in raw}
        size = max([*ids.values(), *special.values()]) + 1
        self.parts: list[tuple[int, int] | None] = [None] * size
        self.pairs: dict[tuple[int, int], int] = {}
        newest = -1
        for m in model["merges"]:
            left, right = (raw[t] for t in (m.split(" ") if isinstance(m, str) else m))
            pair, made = (ids[left], ids[right]), ids[left + right]
            if made <= max(newest, *pair) or self.parts[made]:
                raise ValueError("token ids must rise in merge order, one merge a token")
            newest, self.parts[made], self.pairs[pair] = made, pair, made
        text_of: list[bytes] = [b""] * size
        for b, i in [*ids.items(), *((s.encode(), i) for s, i in special.items())]:
            text_of[i] = b
        self.offsets = np.cumsum([0, *map(len, text_of)])
        self.bytes = np.frombuffer(b"".join(text_of), np.uint8)
        self.length = [len(b) for b in text_of]
        self.shorter = [next((ids[b[:k]] for k in range(len(b) - 1, 0, -1) if b[:k] in ids), -1) for b in text_of]
        self.matcher = ahocorasick.Automaton()
        for b, i in ids.items():
            self.matcher.add_word(b.decode("latin-1"), i)
        self.matcher.make_automaton()
        self.compatible: dict[tuple[int, int], bool] = {}
        self.cut = regex.compile(PIECES).findall
        self.special = special
        self.split_special = regex.compile("(" + "|".join(map(regex.escape, sorted(special, key=len, reverse=True))) + ")").split if special else None
        self.memo = _Memo(self)

    def fits(self, left: int, right: int) -> bool:
        """Whether no merge would cross the border of the two tokens.

        The merges of both are undone, latest first (of two of one kind the right one is the later). ``a`` and ``b``
        are the parts that meet at the border, each until the merge that consumes it; a merge of the two that ranks
        before both consumptions would have come first. Equal merges run from left to right, so one equal to the
        right part's consumption would come first too.
        """
        known = self.compatible.get((left, right))
        if known is not None:
            return known
        a, b, a_until, b_until, ok = left, right, _BORN_LAST, _BORN_LAST, True
        while ok:
            made = self.pairs.get((a, b))
            if made is not None and made < a_until and made <= b_until:
                ok = False
            in_a, in_b = self.parts[a], self.parts[b]
            if in_a and (not in_b or a > b):
                a_until, a = a, in_a[1]
            elif in_b:
                b_until, b = b, in_b[0]
            else:
                break
        if len(self.compatible) > MEMO_PAIRS:
            self.compatible.clear()
        self.compatible[left, right] = ok
        return ok

    def encode_bytes(self, piece: bytes) -> list[int]:
        """The ids of one piece."""
        n = len(piece)
        if not n:
            return []
        longest, length = [-1] * n, self.length
        for end, token in self.matcher.iter(piece.decode("latin-1")):
            longest[end + 1 - length[token]] = token  # later ends are longer
        closed, out, at, token = bytearray(n + 1), [], 0, longest[0]
        while True:
            to = at + length[token]
            if not closed[to] and (not out or self.fits(out[-1], token)):
                out.append(token)
                if to == n:
                    return out
                at, token = to, longest[to]
                continue
            token = self.shorter[token]
            while token < 0:
                closed[at] = 1
                token = out.pop()
                at -= length[token]
                token = self.shorter[token]

    def encode_packed(self, text: str) -> bytes:
        """The ids of a whole text as little-endian unsigned 32-bit integers."""
        if self.split_special is None or not any(s in text for s in self.special):
            return b"".join(map(self.memo.__getitem__, self.cut(text)))
        return b"".join(
            np.uint32(self.special[x]).astype("<u4").tobytes() if i % 2 else b"".join(map(self.memo.__getitem__, self.cut(x)))
            for i, x in enumerate(self.split_special(text))
        )

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.encode_packed(text), "<u4").tolist()

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        """Bytes of the tokens, one after another: every byte's place in the table is its token's offset and its rank."""
        ids = np.asarray(ids, np.int64)
        start, width = self.offsets[ids], self.offsets[ids + 1] - self.offsets[ids]
        done = np.cumsum(width)
        if not len(ids) or not done[-1]:
            return b""
        return self.bytes[np.repeat(start - (done - width), width) + np.arange(done[-1])].tobytes()

    def decode(self, ids: Iterable[int]) -> str:
        return self.decode_bytes(np.asarray(list(ids), np.int64)).decode("utf-8", "replace")


class _Memo(dict):
    def __init__(self, codec: BytePairCodec):
        super().__init__()
        self.codec = codec

    def __missing__(self, piece: str) -> bytes:
        ids = np.asarray(self.codec.encode_bytes(piece.encode("utf-8")), "<u4").tobytes()
        if len(piece) <= MEMO_LENGTH:
            if len(self) >= MEMO_PIECES:
                self.clear()
            self[piece] = ids
        return ids


_LOADED: dict[str, BytePairCodec] = {}


def codec(path: str) -> BytePairCodec:
    """The codec of a vocabulary file, loaded once in each Python process."""
    if path not in _LOADED:
        _LOADED[path] = BytePairCodec(path)
    return _LOADED[path]


def encode_documents(docs: DataFrame, vocabulary: str, key: str = "doc_id", text: str = "text", with_ids: bool = True) -> DataFrame:
    """One row a document: key, ``n_tokens``, ``ids_sha256``, ``decoded_sha256`` and, if wanted, ``ids`` (packed little-endian 32-bit).

    ``vocabulary`` is a path that every executor can read. Null and empty texts have no tokens; texts
    are encoded whole, whatever their length; repeated rows give repeated rows; an empty table gives an empty one. A null key stays
    null, and only key and text are read, so other columns may have any name. Memory is bounded by a batch of rows.
    """
    bound_batches(docs.sparkSession)
    kind = docs.schema[key].dataType.simpleString()
    schema = f"`{key}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(vocabulary)
        for batch in batches:
            counts, shas, back, packed = [], [], [], []
            for t in batch.column(1):
                ids = c.encode_packed(t.as_py() or "")
                counts.append(len(ids) // 4)
                shas.append(hashlib.sha256(ids).hexdigest())
                plain = c.decode_bytes(np.frombuffer(ids, "<u4"))
                back.append(hashlib.sha256(plain.decode("utf-8", "replace").encode()).hexdigest())
                packed.append(ids)
            columns = [batch.column(0), pa.array(counts, pa.int64()), pa.array(shas, pa.string()), pa.array(back, pa.string())]
            yield pa.RecordBatch.from_arrays(columns + [pa.array(packed, pa.binary())] * with_ids, names=[key, "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids"] * with_ids)

    return docs.select(key, text).mapInArrow(run, schema)


def decode_documents(encoded: DataFrame, vocabulary: str, key: str = "doc_id", ids: str = "ids", text: str = "text") -> DataFrame:
    """The texts of packed ids; null ids give an empty text."""
    kind = encoded.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(vocabulary)
        for batch in batches:
            texts = [c.decode_bytes(np.frombuffer(x.as_py() or b"", "<u4")).decode("utf-8", "replace") for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=[key, text])

    return encoded.select(key, ids).mapInArrow(run, f"`{key}` {kind}, `{text}` string")


def public_vocabulary(name: str = "byte_bpe_50k.json") -> str:
    from star_itemsets import _tokenizer_assets

    return _tokenizer_assets.path(name)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return encode_documents(docs, public_vocabulary(), with_ids=False)
