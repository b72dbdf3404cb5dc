import random

import numpy as np
import pytest
import xxhash

from coverage_rewriter.llm import simhash


def slow_fingerprint(text, width=3):
    words, word = [], ""
    for c in (text or "") + " ":
        if c in " \t\n\x0b\x0c\r":
            words += [word] if word else []
            word = ""
        else:
            word += chr(ord(c) + 32) if "A" <= c <= "Z" else c
    if not words:
        return 0
    grams = [" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_components(rows, radius=2):
    rows = [(i, slow_fingerprint(t)) for i, t in rows]
    best = {i: i for i, _ in rows}
    changed = True
    while changed:
        changed = False
        for i, a in rows:
            for j, b in rows:
                if bin(a ^ b).count("1") <= radius and best[j] > best[i]:
                    best[j], changed = best[i], True
    return {(i, f"{f:016x}", best[i]) for i, f in rows}


def test_against_brute_force(spark):
    r = random.Random(3)
    base = [" ".join(r.choice("ab cd EF gh ij kl mn Öp".split()) for _ in range(300)) for _ in range(4)]
    rows = [(i, t) for i, t in enumerate(base)]
    for n in range(40):
        words = r.choice(base).split()
        words[-1 - r.randrange(4)] = f"x{n % 5}"
        rows.append((100 + n, " ".join(words)))
    rows += [(50, ""), (51, None), (52, " \t\x0b\n"), (53, "one"), (54, "ONE"), (55, "a b c"), (56, "x " * 30000)]
    rows += [(1, base[1]), (200, base[0])]
    docs = spark.createDataFrame([(i, t, "en", "extra") for i, t in rows], "doc_id long, text string, fp string, id string")
    got = {(x.id, f"{x.fp & (2**64 - 1):016x}", x.component_id) for x in simhash.near_duplicates(docs).collect()}
    assert got == slow_components(rows)
    assert simhash.near_duplicates(docs).count() == len(rows)


def test_chain_of_links(spark):
    fps = [(1 << (2 * i)) - 1 for i in range(30)]  # neighbours differ by two bits
    links = simhash.fingerprint_links(spark.createDataFrame([(f,) for f in fps], "fp long"))
    from coverage_rewriter.llm.common import connected_components

    roots = {x.node: x.root for x in connected_components(links).collect()}
    assert roots == {f: 0 for f in fps}


def test_empty_table_and_radius(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert simhash.near_duplicates(docs).collect() == []
    with pytest.raises(ValueError):
        simhash.fingerprint_links(docs, 3)


def test_similar_documents_behind_one_fingerprint(spark):
    r = random.Random(5)
    some = lambda n: " ".join(f"w{r.randrange(10**6)}" for _ in range(n))
    hot = "again and again the same " * 300
    twin = some(60)
    texts = [hot + some(60), hot + twin, hot + twin + " edited", hot + some(60), hot + some(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {x.id: x.group for x in simhash.similar_documents(docs).collect()}
    assert got == {0: 0, 1: 1, 2: 1, 3: 3, 4: 4}


def test_pairs_just_above_the_similarity_at_a_large_table_size(spark, monkeypatch):
    r = random.Random(6)
    rows = []
    for g in range(100):
        words = [f"w{r.randrange(10**6)}" for _ in range(150)]
        first = near = " ".join(words)
        while simhash.jaccard(simhash.shingle_set(first), simhash.shingle_set(" ".join(words))) >= 0.8:
            near = " ".join(words)
            words[r.randrange(len(words))] = f"edit{r.randrange(10**6)}"
        rows += [(2 * g, first), (2 * g + 1, near)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(type(docs), "count", lambda self: 12_000_000)
    got = {x.id: x.group for x in simhash.similar_documents(docs).collect()}
    assert got == {i: i - i % 2 for i, _ in rows}


def test_parity_sketches_bound_the_difference():
    r = np.random.default_rng(7)
    for n in (0, 1, 30, 600, 5000):
        a = np.unique(r.integers(0, 1 << 63, n, dtype=np.uint64))
        for kept in (1.0, 0.95, 0.7, 0.0):
            b = np.unique(np.concatenate((a[: int(kept * len(a))], r.integers(0, 1 << 63, n // 9, dtype=np.uint64))))
            x, y = simhash.parity_sketch(a), simhash.parity_sketch(b)
            words = min(len(x), len(y))
            apart = np.bitwise_count(simhash.folded(x, words) ^ simhash.folded(y, words)).sum()
            assert apart <= len(np.setxor1d(a, b))
            if simhash.jaccard(a, b) >= 0.8:
                assert simhash.may_be_similar(x, y, len(a) + len(b), 0.8)


def test_a_hot_passage_and_a_group_of_near_copies(spark):
    """Short texts that are mostly one passage: all share its shingles, few pairs are similar."""
    r = random.Random(8)
    word = lambda: f"w{r.randrange(10**6)}"
    passage = [word() for _ in range(60)]
    rows = [(i, " ".join([word() for _ in range(r.randrange(2, 9))] + passage + [word() for _ in range(r.randrange(2, 9))])) for i in range(120)]
    copy = [word() for _ in range(200)]
    for i in range(120, 200):
        words = list(copy)
        for _ in range(r.randrange(1, 5)):
            words[r.randrange(200)] = word()
        rows.append((i, " ".join(words)))
    sets = {i: simhash.shingle_set(t) for i, t in rows}
    best = {i: i for i, _ in rows}
    pairs = [(a, b) for a in sets for b in sets if a < b and simhash.jaccard(sets[a], sets[b]) >= 0.8]
    for _ in range(20):
        for a, b in pairs:
            best[a] = best[b] = min(best[a], best[b])
    got = {x.id: x.group for x in simhash.similar_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == best and len(set(best.values())) < 200
