import random

from coverage_rewriter.llm import simhash


def make(r, n):
    return " ".join("".join(r.choice("abcdefgh") for _ in range(5)) for _ in range(n))


def test_similar_documents_against_brute_force(spark):
    r = random.Random(1)
    rows = []
    for g in range(12):
        base = make(r, 300).split()
        rows.append((100 * g, " ".join(base)))
        for k in range(1, 6):
            words = list(base)
            for _ in range(k * 2 - 1):
                words[r.randrange(len(words))] = f"edit{r.randrange(99)}"
            rows.append((100 * g + k, " ".join(words)))
    rows += [(5000 + i, make(r, r.randrange(1, 200))) for i in range(40)] + [(7000, ""), (7001, None), (7002, "one"), (7003, "ONE")]
    sets = {i: simhash.shingle_set(t or "") for i, t in rows}
    best = {i: i for i, _ in rows}
    pairs = [(a, b) for a in sets for b in sets if a < b and simhash.jaccard(sets[a], sets[b]) >= 0.8]
    for _ in range(10):
        for a, b in pairs:
            best[a] = best[b] = min(best[a], best[b])
    docs = spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, `group` int")
    got = {x.id: x.group for x in simhash.similar_documents(docs).collect()}
    assert set(got) == set(best)
    assert got == best


def test_pipeline_on_a_small_table(spark, tmp_path):
    import corpus_pipeline as P

    r = random.Random(2)
    good = [make(r, 120) for _ in range(150)]
    rows = [(i, t, "en", f"s{i % 4}", len(t)) for i, t in enumerate(good)]
    rows += [(200 + i, " ".join("##### !!" for _ in range(60)), "en", "s1", 500) for i in range(60)]
    edited = good[3].split()
    edited[50] = "changed"
    leak = make(r, 30)
    rows += [(300, good[5], "en", "s2", 1), (301, " ".join(edited), "en", "s2", 1), (302, good[9] + " " + leak, "en", "s0", 1), (303, None, "en", "s0", 0)]
    boiler = "first shared line of it\nsecond shared line of it"
    rows += [(310 + i, f"{make(r, 60)}\n{boiler}\n{make(r, 60)}", "en", None, 1) for i in range(5)]
    here = f"file://{tmp_path}"
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{here}/documents.parquet")
    labels = [(i, int(i < 200), 0) for i in range(260) if i < 150 or i >= 200]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{here}/labels.parquet")
    spark.createDataFrame([(1, leak)], "item_id long, text string").write.parquet(f"{here}/benchmark.parquet")
    docs, kept = spark.read.parquet(f"{here}/documents.parquet"), {}
    columns = docs.columns
    for name, stage in P.STAGES:
        docs = stage(spark, docs, here)
        docs.write.parquet(f"{here}/out-{name.replace(' ', '-')}")
        docs = spark.read.parquet(f"{here}/out-{name.replace(' ', '-')}")
        kept[name] = {x.doc_id: x for x in docs.collect()}
        if name != "packing":
            assert docs.columns == columns
    quality = set(kept["quality"])
    assert not quality & set(range(200, 260)) and set(range(150)) <= quality
    assert set(kept["line dedup"]) == quality
    assert [boiler in kept["line dedup"][310 + i].text for i in range(5)] == [True] + [False] * 4
    near = set(kept["near-dedup"])
    assert {3, 5, 9, 302} <= near and not near & {300, 301}
    clean = set(kept["decontamination"])
    assert clean == near - {302}
    assert set(kept["packing"]) == clean
    again = {x.doc_id for x in P.run(spark, here).collect()}
    assert again == clean


def test_null_and_repeated_ids_lose_only_their_own_texts(spark, tmp_path):
    import corpus_pipeline as P

    r = random.Random(3)
    a, b, c, d, e, leak = (make(r, 80) for _ in range(6))
    rows = [(None, a), (None, b), (1, c), (2, c + " more"), (2, d), (2, d), (2, e), (None, leak), (7, leak[:300]), (7, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = P.keep_one_of_similar(spark, docs, "").collect()
    assert sorted(x.text or "" for x in kept) == sorted([a, b, c, d, e, leak, leak[:300], ""])
    spark.createDataFrame([(1, leak)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    clean = P.drop_benchmark_passages(spark, docs, f"file://{tmp_path}").collect()
    assert sorted(x.text or "" for x in clean) == sorted([a, b, c, c + " more", d, d, e, ""])


def test_near_dedup_meets_documents_by_ball_hashing_first(spark, monkeypatch):
    import corpus_pipeline as P

    r, asked = random.Random(4), []
    a, b, c = make(r, 2000), make(r, 60), " ".join(["the", "same", "words"] * 400)
    near, far = a + " more", b.split()
    far[2] = "changed"
    rows = [(1, a), (2, near), (3, b), (4, " ".join(far)), (5, f"{c} {make(r, 40)}"), (6, f"{c} {make(r, 40)}"), (7, make(r, 50))]
    prints = [simhash.majority(simhash.shingle_hashes(t, 3)) for _, t in rows]
    assert (prints[0] ^ prints[1]).bit_count() <= 2 < (prints[2] ^ prints[3]).bit_count() and prints[4] == prints[5]
    pairs = simhash._fingerprint_pairs

    def seen(made):
        met = pairs(made)
        asked.append({frozenset((x.u, x.v)) for x in met.collect()})
        return met

    monkeypatch.setattr(simhash, "_fingerprint_pairs", seen)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = {x.doc_id for x in P.keep_one_of_similar(spark, docs, "").collect()}
    key = {i: simhash.set_key(simhash.shingle_set(t)) for i, t in rows}
    assert asked == [{frozenset((key[1], key[2])), frozenset((key[5], key[6]))}]
    # equal fingerprints of texts that are not similar do not link; what the radius misses is met by prefixes
    assert kept == {1, 3, 5, 6, 7}
