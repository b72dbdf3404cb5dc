import random
import time

import pytest
from pyspark.sql import functions as F

from coverage_rewriter.llm import line_dedup as L


def slow(rows, m):
    """Documents in order of id and text; later copies of m lines go but for first ones."""
    order = sorted({(i, t) for i, t in rows if t is not None}, key=lambda x: x[0])
    windows = {}
    for doc in order:
        lines = doc[1].split("\n")
        for i in range(len(lines) - m + 1):
            windows.setdefault(tuple(lines[i : i + m]), []).append((doc, i))
    gone, stay = {}, {}
    for places in windows.values():
        for n, (doc, i) in enumerate(places):
            (gone if n else stay if len(places) > 1 else {}).setdefault(doc, set()).update(range(i, i + m))
    out = []
    for i, t in rows:
        lines = [] if t is None else t.split("\n")
        dead = gone.get((i, t), set()) - stay.get((i, t), set())
        kept = None if t is None else "\n".join(x for k, x in enumerate(lines) if k not in dead)
        out.append((i, len(lines), len(dead), kept))
    return out


def slow_runs(rows, m):
    """(id, start, end) of the maximal repeated runs, by growing each line by line."""
    docs = {i: t.split("\n") for i, t in rows}
    found = set()
    for i, lines in docs.items():
        reach = -1
        for a in range(len(lines)):
            n = 0
            while a + n < len(lines):
                run = lines[a : a + n + 1]
                places = [(j, b) for j, ls in docs.items() for b in range(len(ls) - n) if ls[b : b + n + 1] == run]
                if len(places) < 2:
                    break
                n += 1
            if n >= m and a + n > reach:
                found.add((i, a, a + n))
            reach = max(reach, a + n if n >= m else -1)
    return found


def rows():
    r = random.Random(2)
    pool = [f"line {k}" for k in range(12)] + ["", "x"]
    made = [(i, "\n".join(r.choice(pool) for _ in range(r.randrange(1, 14)))) for i in range(50)]
    made += [(60, None), (61, ""), (62, "\n"), (63, "x\n" * 40), (64, made[3][1]), (65, "new\nwords")]
    return made + [made[5], (66, "long " * 5000 + "\nline 1\nline 2")]


@pytest.mark.parametrize("m", [1, 2, 3, 4])
def test_against_brute_force(spark, m):
    given = rows()
    docs = spark.createDataFrame([(i, t, "a", 1) for i, t in given], "doc_id long, text string, doc string, rank int")
    done = L.dedup(docs, m)
    got = sorted((r.doc_id, r["__n_lines"], r["__n_removed"], r.text or "") for r in done.collect())
    assert got == sorted((i, n, k, t or "") for i, n, k, t in slow(given, m))
    assert set(docs.columns) <= set(done.columns)


def test_suffix_ranks_are_ordered_like_their_lines(spark):
    docs = spark.createDataFrame([(1, "a\nb\nc\na\nb\nd"), (2, "a\nb\nc\nb\nd")], "doc_id long, text string")
    levels = L.suffix_levels(L.line_ids(docs))
    first = {(r.doc, r.at): r.rank for r in L.suffix_ranks(levels, 1).collect()}
    two = {(r.doc, r.at): r.rank for r in L.suffix_ranks(levels, 2).collect()}
    assert {(r.doc, r.at) for r in L.suffix_ranks(levels, 3).collect()} == {(1, 0), (2, 0)}
    assert L.suffix_ranks(levels, 9).collect() == []
    assert two[1, 0] == two[2, 0] == two[1, 3] and (1, 2) not in two
    for a in two:
        for b in two:
            pair = lambda x: (first[x], first[x[0], x[1] + 1])
            assert (two[a] < two[b]) == (pair(a) < pair(b))


def test_first_copies_stay_whole(spark):
    given = [(1, "A\nB"), (2, "B\nC"), (3, "A\nB\nC\nD"), (4, "C\nD")]
    docs = spark.createDataFrame(given, "doc_id long, text string")
    assert {r.doc_id: r.text for r in L.dedup(docs).collect()} == {1: "A\nB", 2: "B\nC", 3: "C\nD", 4: ""}


def test_a_text_of_a_hundred_thousand_lines(spark):
    many = [f"line {k}" for k in range(100_000)]
    docs = spark.createDataFrame([(1, "\n".join(many[::2])), (2, "\n".join(many)), (3, "\n".join(many[50_000:]))], "doc_id long, text string")
    began = time.time()
    got = {r.doc_id: r["__n_removed"] for r in L.dedup(docs).select("doc_id", "__n_removed", F.length("text")).collect()}
    assert got == {1: 0, 2: 0, 3: 50_000} and time.time() - began < 60


def test_empty_table_and_null_id(spark):
    docs = spark.createDataFrame([], "doc_id long, text string")
    assert L.dedup(docs).collect() == []
    some = spark.createDataFrame([(None, "p\nq"), (4, "p\nq\nr")], "doc_id long, text string")
    assert {(r.doc_id, r.text) for r in L.dedup(some).collect()} == {(None, "p\nq"), (4, "r")}
    with pytest.raises(ValueError):
        L.dedup(some, 0)


def test_maximal_runs(spark):
    docs = spark.createDataFrame([(1, "a\nb\nc\nx"), (2, "y\na\nb\nc\nz\nb\nc")], "doc_id long, text string")
    got = {(r.doc, r.start, r.end) for r in L.maximal_runs(docs).collect()}
    assert got == {(1, 0, 3), (2, 1, 4), (2, 5, 7)}


@pytest.mark.parametrize("m", [1, 3])
def test_maximal_runs_against_brute_force(spark, m):
    r = random.Random(9)
    given = [(i, "\n".join(r.choice("abc") for _ in range(r.randrange(1, 12)))) for i in range(14)]
    given += [(20, given[3][1] + "\n" + given[4][1]), (21, "\n".join("xyzxyzxyzxyzxyz")), (22, "q\n" * 9)]
    docs = spark.createDataFrame(given, "doc_id long, text string")
    assert {(r.doc, r.start, r.end) for r in L.maximal_runs(docs, m).collect()} == slow_runs(given, m)


def test_a_long_line_is_a_run_by_itself(spark):
    long, short = " ".join(f"w{k}" for k in range(50)), " ".join(f"w{k}" for k in range(49))
    alone = "alone " + long
    given = [(1, f"a\n{long}\nb\n{short}"), (2, f"c\n{long}\nd\n{short}"), (3, long), (4, alone), (5, alone), (6, f"e\n{alone}\nf\n{long}"), (None, f"g\n {short}")]
    docs = spark.createDataFrame(given, "doc_id long, text string")
    got = {r.doc_id: r.text for r in L.dedup(docs, min_words=50).collect()}
    assert got == {None: f"g\n {short}", 1: given[0][1], 2: f"c\nd\n{short}", 3: "", 4: alone, 5: alone, 6: "e\nf"}
    assert {r.doc_id: r.text for r in L.dedup(docs).collect()} == dict(given)
