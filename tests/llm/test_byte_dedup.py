import hashlib
import random

import numpy as np
import pytest

from coverage_rewriter.llm import byte_dedup as B


def slow(texts, length):
    """Per text: removed flags, by looking every string up among all."""
    data = [(t or "").encode() for t in texts]
    seen = {}
    for d in data:
        for i in range(len(d) - length + 1):
            seen[d[i : i + length]] = seen.get(d[i : i + length], 0) + 1
    out = []
    for d in data:
        gone = [False] * len(d)
        for i in range(len(d) - length + 1):
            if seen[d[i : i + length]] > 1:
                gone[i : i + length] = [True] * length
        spans = sum(g and (i == 0 or not gone[i - 1]) for i, g in enumerate(gone))
        kept = bytes(b for b, g in zip(d, gone) if not g)
        out.append((len(d), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return out


def texts():
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdeé") for _ in range(r.randrange(1, 6)))
    line = lambda n: " ".join(word() for _ in range(n))
    shared = [line(12) for _ in range(4)]
    out = [None, "", "a" * 19, "a" * 20, "b" * 300, "ab" * 150, "x" * 20 + "y" * 20, line(5)]
    for _ in range(60):
        parts = [line(r.randrange(1, 12))]
        if r.random() < 0.7:
            parts.append(r.choice(shared)[r.randrange(8) :])
        parts.append(line(r.randrange(0, 8)))
        out.append(" ".join(parts))
    return out + out[10:14] + [line(3000)]


@pytest.mark.parametrize("hot, block", [(10_000, 10_000), (3, 8)])
def test_against_brute_force(spark, monkeypatch, hot, block):
    monkeypatch.setattr(B, "HOT_CONTEXTS", hot)
    monkeypatch.setattr(B, "BLOCK_CONTEXTS", block)
    given = texts()
    docs = spark.createDataFrame([(i, t, "m", "k") for i, t in enumerate(given)], "doc_id long, text string, mark string, key string")
    rows = B.digest(B.remove_repeats(docs, 20)).collect()
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in rows}
    assert len(rows) == len(given) and got == dict(enumerate(slow(given, 20)))


def test_repeated_rows_null_ids_and_empty_tables(spark):
    text = "the quick brown fox jumps over the lazy dog"
    docs = spark.createDataFrame([(1, text), (1, text), (None, "nothing is repeated in here at all")], "doc_id long, text string")
    got = sorted((r.doc_id or 0, r.n_removed) for r in B.digest(B.remove_repeats(docs, 20)).collect())
    assert got == [(0, 0), (1, len(text)), (1, len(text))]
    assert B.remove_repeats(docs.limit(0), 20).collect() == []


def test_pieces_of_a_long_text_give_the_same_anchors(monkeypatch):
    data = np.random.default_rng(0).integers(97, 101, 30_000).astype(np.uint8)
    whole = B.anchors(data, 40, 16)
    monkeypatch.setattr(B, "PIECE", 1000)
    for a, b in zip(whole, B.anchors(data, 40, 16)):
        assert (a == b).all()


def test_equal_strings_mark_the_same_anchor():
    r = np.random.default_rng(1)
    common = r.integers(97, 123, 200).astype(np.uint8)
    for _ in range(50):
        left, right = (np.concatenate([r.integers(97, 123, r.integers(0, 90)).astype(np.uint8), common, r.integers(97, 123, 50).astype(np.uint8)]) for _ in range(2))
        sets = []
        for text in (left, right):
            at = bytes(text).find(bytes(common))
            found = B.anchors(text)[0] - at
            sets.append(set(found[(found >= 0) & (found <= 200 - B.GRAM)].tolist()))
        assert sets[0] & sets[1]


def test_difference_cover():
    assert {(a - b) % B.PERIOD for a in B.COVER for b in B.COVER} == set(range(B.PERIOD))


def test_cover_ranks_order_suffixes():
    text = np.random.default_rng(2).integers(97, 99, 700).astype(np.uint8)
    starts = np.array([i for i in range(700) if i % B.PERIOD in B.COVER])
    last = B.cover_ranks(text, starts, 200)[-1]
    depth = B.PERIOD * 4
    want = sorted(range(len(starts)), key=lambda i: bytes(text[starts[i] : starts[i] + depth]))
    keys = [bytes(text[starts[i] : starts[i] + depth]) for i in want]
    for (i, a), (j, b) in zip(zip(want, keys), zip(want[1:], keys[1:])):
        assert last[i] < last[j] if a != b else last[i] == last[j]
