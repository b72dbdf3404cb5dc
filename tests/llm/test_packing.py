import os
import random

import numpy as np
import pytest

from coverage_rewriter.llm import conflict_packing as C
from coverage_rewriter.llm import token_packing as T


def slow_best_fit(sizes, capacity, marks=None):
    rows, free, held = [], [], []
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        fits = [b for b in range(len(rows)) if free[b] >= sizes[i] and not (marks and marks[i] & held[b])]
        if sizes[i] > capacity or not fits:
            rows.append([])
            free.append(capacity)
            held.append(set())
            b = len(rows) - 1
            if sizes[i] > capacity:
                free[b] = sizes[i]
        else:
            b = min(fits, key=lambda b: (free[b], b))
        rows[b].append(i)
        free[b] = free[b] - sizes[i] if sizes[i] <= capacity else -1
        held[b] |= marks[i] if marks else set()
    return rows


def test_capacity_tree_finds_the_tightest_row():
    r = random.Random(1)
    for _ in range(200):
        sizes = [r.randrange(1, 33) for _ in range(r.randrange(0, 40))]
        got, want = T.best_fit_decreasing(sizes, 32), slow_best_fit(sizes, 32)
        used = lambda rows: sorted(sum(sizes[i] for i in row) for row in rows)
        assert sorted(i for row in got for i in row) == list(range(len(sizes))) and used(got) == used(want)


def test_conflicts_against_brute_force():
    r = random.Random(2)
    for _ in range(150):
        items = [(r.randrange(0, 40), r.choice(["a", "b", "c", None]), r.choice([1, 2, 3, 4, None])) for _ in range(r.randrange(0, 40))]
        marks = [{x for x in (("s", s), ("c", c)) if x[1] is not None} for _, s, c in items]
        rows = slow_best_fit([n for n, _, _ in items], 32, marks)
        want = {i: b for b, row in enumerate(rows) for i in row}
        assert C.pack_items(items, 32) == [want[i] for i in range(len(items))]


def test_conflict_packing_of_a_table(spark):
    rows = [(i, 10 + i % 7, f"s{i % 3}", i % 5) for i in range(200)] + [(300, 5000, "s0", 1), (301, None, None, None), (302, 0, "s1", None), (7, 3, "s9", 9)]
    items = spark.createDataFrame([(*r, "x") for r in rows], "id long, length long, source string, cluster long, bin string")
    got = C.pack(items, capacity=64, shard_items=64).collect()
    assert sorted(r.id for r in got) == sorted(r[0] for r in rows)
    facts, bins = {}, {}
    for i, n, s, c in rows:
        facts.setdefault(i, []).append((n or 0, s, c))
    for r in got:
        bins.setdefault((r.shard, r.bin), []).append(r)
    for members in bins.values():
        if members[0].oversize:
            assert len(members) == 1 and members[0].id == 300
            continue
        assert sum(m.length for m in members) <= 64
        assert sorted(m.slot for m in members) == list(range(len(members)))
        known = [facts[m.id][0] for m in members if len(facts[m.id]) == 1]
        for part in (1, 2):
            marks = [k[part] for k in known if k[part] is not None]
            assert len(marks) == len(set(marks))
    assert C.pack(items.limit(0)).collect() == []


@pytest.mark.skipif(not os.path.exists(T.VOCABULARY), reason="no vocabulary file")
def test_round_trip(spark):
    r = random.Random(3)
    texts = {i: " ".join(r.choice("the cat sät on 12 mats!".split()) for _ in range(r.randrange(1, 80))) for i in range(60)}
    texts |= {100: "", 101: None, 102: "long text " * 3000, 103: " \n\t", 104: "<|endoftext|>"}
    docs = spark.createDataFrame([(i, t, "q") for i, t in texts.items()], "doc_id long, text string, row string")
    packed = T.pack(docs, capacity=64, shard_bytes=4000)
    encode = T.encoder().encode_ordinary
    want = {i: encode(t) for i, t in texts.items() if t}
    pieces = {}
    for x in T.unpack(packed).collect():
        pieces.setdefault(x.doc_id, {})[x.start] = x.ids
    assert {i: [t for s in sorted(p) for t in p[s]] for i, p in pieces.items()} == want
    for row in packed.collect():
        cuts = row.cu_seqlens
        assert cuts[0] == 0 and cuts[-1] == row.used <= 64 and len(cuts) == len(row.doc_ids) + 1
        places = np.frombuffer(row.positions, "<u4")
        for a, b in zip(cuts, cuts[1:]):
            assert places[a:b].tolist() == list(range(b - a))
        assert len(row.ids) == 4 * 64 and not np.frombuffer(row.ids, "<u4")[row.used :].any()
    assert T.digest(packed).count() == packed.count()
    assert T.pack(docs.limit(0)).collect() == []


def test_written_rows_come_back(spark, tmp_path):
    docs = spark.createDataFrame([(1, "a few words"), (2, "and some more")], "doc_id long, text string")
    packed = T.pack(docs, capacity=16)
    T.write_packed(packed, f"file://{tmp_path}/packed")
    back = spark.read.parquet(f"file://{tmp_path}/packed")
    assert sorted(map(tuple, T.digest(back).collect())) == sorted(map(tuple, T.digest(packed).collect()))
