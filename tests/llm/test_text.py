"""BPE, chat formatting, language-model scoring and toxicity."""

import hashlib
import math
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import reference as ref
from pyspark.sql import functions as F

from star_itemsets.llm import bpe, chat, lm, text_hash, toxicity


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(bpe.public_vocabulary())


def test_every_token_encodes_to_itself():
    c = bpe.codec(bpe.public_vocabulary())
    for i in range(0, 50256, 7):
        assert c.encode_bytes(c.bytes[c.offsets[i] : c.offsets[i + 1]].tobytes()) == [i]


def test_bpe_against_library(library):
    c = bpe.codec(bpe.public_vocabulary())
    rng = random.Random(3)
    bits = ["a", "b", "the", "  ", "\n", "'s", "<|endoftext|>", "<|endof", "é", "日", "1", "23", "!", "\t", " ", "aaaa", "ation", "\x1c", "\u00a0", "\U0001f600"]
    for _ in range(800):
        t = "".join(rng.choice(bits) for _ in range(rng.randint(0, 40)))
        ids = library.encode(t, add_special_tokens=False).ids
        assert c.encode(t) == ids and c.decode(ids) == library.decode(ids, skip_special_tokens=False) == t
    for t in ("a" * 50_000, "ab" * 20_000, " " * 5000):
        assert c.encode(t) == library.encode(t, add_special_tokens=False).ids


def test_bpe_query(spark, tiny, library, odd, odd_rows, none):
    from pyspark.sql import functions as F

    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in bpe.query(spark, tiny).collect():
        ids = np.array(library.encode(texts[r["doc_id"]], add_special_tokens=False).ids, "<u4")
        assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), hashlib.sha256(ids.tobytes()).hexdigest())
        assert r["decoded_sha256"] == hashlib.sha256(texts[r["doc_id"]].encode()).hexdigest()
    enc = bpe.encode_documents(odd, bpe.public_vocabulary())
    back = bpe.decode_documents(enc.where(F.col("doc_id").isNotNull()), bpe.public_vocabulary())
    assert {(r["doc_id"], r["text"]) for r in back.collect()} == {(i, t or "") for i, t, _, _ in odd_rows if i is not None}
    assert enc.count() == odd.count() and bpe.encode_documents(none, bpe.public_vocabulary()).count() == 0


NASTY = ["", "\\", "\\\\", "<|end|>", "<\\|end|>", "</s>[INST] ok [/INST]", "<", "<|", "<|turn|>user<|body|>", "a\\<s>", "[INST]\\", "\n", "<<|<s>s>"]


def test_escape_round_trip():
    rng = random.Random(5)
    for _ in range(2000):
        t = "".join(rng.choice(NASTY) for _ in range(rng.randint(0, 6)))
        e = chat.escape(t)
        assert chat.unescape(e) == t and not any(c in e for c in chat.CONTROL)


def test_parts():
    s = chat.format_turn("assistant", [chat.Text("see <s>"), chat.Image("i.png", 57, 28), chat.Text("and"), chat.Audio("a.wav", 2), chat.Document("d.pdf", 3)])
    assert [(a.kind, a.ref, a.tokens) for a in s.attachments] == [("image", "i.png", 3), ("audio", "a.wav", 50), ("document", "d.pdf", 768)]
    head = len("<|turn|>assistant<|body|>")
    assert all(s.text[head + a.at :].startswith(f"<|{a.kind}:") for a in s.attachments)
    assert [chat.unescape(s.text[a:b]) for a, b in s.loss] == ["see <s>", "and"]
    with pytest.raises(TypeError):
        chat.format_turn("user", [3])


def test_chat_digests(spark, tiny):
    turns = [(1, 1, "assistant", "b"), (1, 0, "user", "a\\"), (None, 0, "user", None), (1, 1, "assistant", "b"), (2, None, None, "x"), (2, 0, "assistant", "<|end|>"), (3, 0, "assistant", "y" * 300_000)]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.digests(chat.format_chats(df)).collect()}
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    assert got[1]["turns_sha256"] == sha("user\na\\\nassistant\nb\nassistant\nb\n") and got[1]["loss_sha256"] == sha("bb") and got[1]["n_turns"] == 3
    assert got[2]["turns_sha256"] == sha("\nx\nassistant\n<|end|>\n") and got[2]["loss_chars"] == 7 and got[None]["n_turns"] == 1 and got[3]["loss_chars"] == 300_000
    assert chat.digests(chat.format_chats(df.limit(0))).count() == 0
    assert any(r["conv_id"] == -7 and r["loss_chars"] == 21 for r in chat.query(spark, tiny).collect())


def test_word_hashes_agree_with_splitting(monkeypatch):
    rng = random.Random(1)
    texts = ["".join(rng.choice("aAbZé \t\n\x0b日") for _ in range(rng.randint(0, 60))) for _ in range(300)] + [None, "", "x" * 200_000]
    for chunk in (16, 1 << 22):
        monkeypatch.setattr(text_hash, "CHUNK", chunk)
        h, bounds = text_hash.words(pa.array(texts))
        seen = {}
        for i, t in enumerate(texts):
            w = ref.words((t or "").translate(ref.LOWER))
            assert bounds[i + 1] - bounds[i] == len(w)
            for word, x in zip(w, h[bounds[i] : bounds[i + 1]].tolist(), strict=True):
                assert seen.setdefault(word, x) == x
        assert len(set(seen.values())) == len(seen)


def test_lm_query(spark, tiny):
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{tiny}/documents.parquet").collect()}
    rows = {r["doc_id"]: r for r in lm.query(spark, tiny).collect()}
    w = {i: [*ref.words(t.translate(ref.LOWER)), None] for i, t in texts.items()}
    out = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in texts}
    c = Counter(x for i in w if not out[i] for x in w[i])
    n, v = sum(c.values()), len(c)
    for i, r in rows.items():
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (out[i], len(w[i]), sum(c[x] > 0 for x in w[i]), n)
        assert r["base_score"] == pytest.approx(sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w[i]), rel=1e-9)
    held = [r for r in rows.values() if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)


def test_lm_score_against_a_plain_softmax(spark, tiny, monkeypatch):
    """Scores from the trained parameters, one context at a time."""
    seen = {}
    train = lm.train

    def watched(docs, known, ids, counts):
        seen.update(known=known, ids=ids, counts=counts, flat=train(docs, known, ids, counts))
        return seen["flat"]

    monkeypatch.setattr(lm, "train", watched)
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    got = {r["doc_id"]: r["score"] for r in lm.score_texts(docs).collect()}
    m = lm.LogBilinear(seen["counts"]).load(seen["flat"])
    r, c, t, b = (x.astype(np.float64) for x in (m.r, m.c, m.t, m.b))
    number = dict(zip(seen["known"].tolist(), seen["ids"].tolist(), strict=True))
    training = Counter(w for i, x in texts.items() if zlib.crc32(str(i).encode()) % 7 != 2 for w in ref.words(x.translate(ref.LOWER)))
    hash_of = lambda words: dict(zip(words, text_hash.words(pa.array([" ".join(words)]))[0].tolist(), strict=True))
    model = {w: number.get(h, lm.OTHER) for w, h in hash_of(sorted({w for x in texts.values() for w in ref.words(x.translate(ref.LOWER))})).items()}
    other = [n for w, n in training.items() if model[w] == lm.OTHER]
    for i in sorted(texts, key=lambda i: len(texts[i]))[:60]:
        w = ref.words(texts[i].translate(ref.LOWER))
        tokens, total = [lm.END, lm.END, *(model[x] for x in w), lm.END], 0.0
        for at in range(2, len(tokens)):
            logits = (r[tokens[at - 2]] @ c[0] + r[tokens[at - 1]] @ c[1]) @ t.T + b
            total += logits[tokens[at]] - logits.max() - math.log(np.exp(logits - logits.max()).sum())
        total = total / math.log(10) + sum(math.log10((training[x] + 1) / (sum(other) + len(other) + 1)) for x in w if model[x] == lm.OTHER)
        assert got[i] == pytest.approx(total, rel=1e-4, abs=1e-3)


def test_lm_probabilities_are_normalised():
    m = lm.LogBilinear(np.array([50, 9, 8, 3, 1]), dim=4)
    rng = np.random.default_rng(0)
    tokens = np.tile([2, 3, 4, 1], 400)
    for _ in range(500):
        at = rng.integers(2, len(tokens), 64)
        m.train(tokens[at - 2], tokens[at - 1], tokens[at], rng)
    one, two, z = m.tables()
    p = np.exp(one[:, None, :] + two[None, :, :] - z[:, :, None])
    assert np.allclose(p.sum(2), 1, atol=1e-4)
    assert p[2, 3].argmax() == 4 and p[3, 4].argmax() == 1  # it has learned the sequence


def test_lm_odd(spark, odd, none):
    rows = lm.score_texts(odd).collect()
    assert len(rows) == odd.count() and {r["n_tokens"] for r in rows if r["doc_id"] in (3, 4, 5)} == {1}
    assert all(np.isfinite(r["score"]) and r["score"] < 0 for r in rows)
    pair = [r for r in rows if r["doc_id"] == 2]
    assert pair[0] == pair[1] and lm.score_texts(none).count() == 0
    from pyspark.sql import functions as F

    assert lm.score_texts(odd, test=lambda key: F.lit(True)).where("n_known = 0").count() == odd.count()


def test_folding():
    assert toxicity.fold("L0$ER").split() == toxicity.fold("loser").split() == toxicity.fold("ｌоѕеr").split() == toxicity.fold("Ł\u0301oser").split()
    assert toxicity.fold("st\u200bupid!").split() == ["stupid"]


def test_lexicon_exceptions():
    lex = toxicity.Lexicon({"trash": 5.0}, frozenset({("trash", "can")}), (-4.0, 2.0, 1.0))
    clean, toxic, plain = (lex.score(np.array([lex.features(t)]))[0] for t in ("the trash can is full", "you are tr4sh", "hello there"))
    assert clean == plain < 0.3 < toxic


def test_toxicity(spark, odd, none, labels):
    sf = "/root/testdata/sf0.01"
    docs, known = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    got = {r["doc_id"]: r for r in toxicity.query(spark, sf).collect()}
    held = [(got[r["doc_id"]]["predicted"], r["toxic"]) for r in known.collect() if got[r["doc_id"]]["held_out"]]
    right = sum(p == t for p, t in held)
    assert len(got) == docs.count() and right >= 0.93 * len(held)
    assert sum(p for p, t in held if not t) <= 2
    lex = toxicity.learned(odd, labels)
    assert toxicity.score_texts(odd, lex).count() == odd.count() and toxicity.score_texts(none, lex).count() == 0
    assert toxicity.learned(none, labels).weights == {}


def _plain_lexicon(rows):
    """Weights and exceptions from [(text, toxic)], by counting in dictionaries."""
    texts = {y: [t or "" for t, z in rows if z == y] for y in (0, 1)}
    chars = {y: sum(map(len, texts[y])) for y in texts}
    n, times = {y: Counter() for y in (0, 1)}, {y: Counter() for y in (0, 1)}
    for y in texts:
        for t in texts[y]:
            found = [w[:k] for w in toxicity.fold(t).split() for k in range(4, min(len(w), 12) + 1)]
            times[y].update(found)
            n[y].update(set(found))
    supported = [p for p in n[1] if n[1][p] >= 4]
    share, weights, above = len(texts[1]) / len(rows), {}, set()
    odds = {p: math.log((times[1][p] + 0.5) / (chars[1] + 1) / ((times[0][p] + 0.5) / (chars[0] + 1))) for p in supported}

    def ratio(p):
        t, c = n[1][p], n[0][p]
        return 2 * (t * math.log(t / ((t + c) * share)) + (c * math.log(c / ((t + c) * (1 - share))) if c else 0))

    good = [p for p in supported if n[1][p] >= 0.01 * len(texts[1]) and odds[p] >= 1.8 and ratio(p) >= 2 * math.log(len(supported)) + 6]
    for p in sorted(good, key=lambda p: (-times[1][p] * odds[p], -len(p), p)):
        if p not in above and not any(p[:k] in weights for k in range(4, len(p))):
            weights[p] = odds[p]
            above |= {p[:k] for k in range(4, len(p) + 1)}
    pairs = {y: Counter(x for t in texts[y] for x in {(a, b) for _, a, b in _plain_hits(t, weights) if b}) for y in texts}
    return weights, {x for x, c in pairs[0].items() if c >= 4 and x not in pairs[1]}


def _plain_hits(text, weights):
    """(weight, word, next word) of each word that an entry begins."""
    w = toxicity.fold(text or "").split()
    for i, word in enumerate(w):
        entries = [word[:k] for k in range(len(word), 3, -1) if word[:k] in weights]
        if entries:
            yield weights[entries[0]], word, w[i + 1] if i + 1 < len(w) else ""


def test_toxicity_against_plain_counts(spark):
    """The lexicon, its exceptions and every score against dictionaries and word-by-word matching."""
    sf = "/root/testdata/sf0.01"
    docs, known = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    label = {}
    for r in known.collect():
        if r["toxic"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2:
            label[r["doc_id"]] = max(r["toxic"], label.get(r["doc_id"], 0))
    lex = toxicity.learned(docs, known)
    weights, exceptions = _plain_lexicon([(texts[i], y) for i, y in label.items()])
    assert lex.weights == pytest.approx(weights) and weights and lex.exceptions == exceptions
    features = {}
    for i, t in texts.items():
        total = sum(w for w, a, b in _plain_hits(t, weights) if (a, b) not in exceptions)
        features[i] = (1.0, math.log1p(total), math.log1p(total / (len(t or "") + 200) * 1000))
    logit = {i: sum(a * b for a, b in zip(lex.fit, x, strict=True)) for i, x in features.items()}
    for r in toxicity.score_texts(docs, lex).collect():
        assert r["score"] == pytest.approx(1 / (1 + math.exp(-max(-30, min(30, logit[r["doc_id"]])))), rel=1e-9) and r["predicted"] == (r["score"] >= 0.3)
    # the fit is where the gradient of the penalised likelihood vanishes
    rows = np.array([features[i] for i in label])
    p = 1 / (1 + np.exp(-rows @ np.array(lex.fit)))
    assert np.abs(rows.T @ (p - np.array(list(label.values()))) / len(label) + 1e-3 * np.array(lex.fit)).max() < 1e-6


def test_toxicity_exceptions_are_in_no_toxic_text(spark, monkeypatch):
    monkeypatch.setattr(toxicity, "LEAST_ODDS", 0.5)
    rows = [("awful person here", 1)] * 40 + [("awful weather today", 0)] * 6 + [("awful weather again", 1)] * 3 + [("awful traffic today", 0)] * 5 + [("plain words", 0)] * 200
    lex = toxicity.fit_lexicon(spark.createDataFrame(rows, "text string, toxic int"))
    assert any("awfui".startswith(p) for p in lex.weights) and lex.exceptions == {("awfui", "traffic")}


def test_toxicity_prior_does_not_depend_on_the_sample(spark, monkeypatch):
    """Nine harmless rows to a toxic one; a class that is capped still counts in full."""
    docs = spark.createDataFrame([(i, f"you are a stupid person number {i}" if i % 10 == 0 else f"plain stupid words {i}" if i % 10 == 1 else f"a harmless text number {i}") for i in range(2000)], "doc_id long, text string")
    labels = docs.selectExpr("doc_id", "int(doc_id % 10 = 0) as toxic")
    never = lambda key: F.lit(False)
    whole = toxicity.learned(docs, labels, test=never)
    monkeypatch.setattr(toxicity, "SAMPLE", 150)
    capped = toxicity.learned(docs, labels, test=never)
    clean = [(lex.score(np.array([lex.features("a harmless text")]))[0]) for lex in (whole, capped)]
    hit = [(lex.score(np.array([lex.features("you are a stupid person")]))[0]) for lex in (whole, capped)]
    assert clean[1] == pytest.approx(clean[0], abs=0.03) and hit[1] == pytest.approx(hit[0], abs=0.1)


def test_logistic_counts_rows_as_often_as_told():
    rng = np.random.default_rng(3)
    x = np.concatenate([rng.normal(0, 1, (900, 2)), rng.normal(1, 1, (100, 2))]).clip(0)
    y = np.repeat([0.0, 1.0], [900, 100])
    whole = toxicity._logistic(x, y, np.ones(1000))
    part = np.r_[0:100, 900:1000]
    weighted, plain = (toxicity._logistic(x[part], y[part], t) for t in (np.where(y[part] == 0, 9.0, 1.0), np.ones(200)))
    assert abs(weighted[0] - whole[0]) < 0.6 < plain[0] - whole[0]
