import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from coverage_rewriter.llm import decontam, hamming_topk, quality, secrets, toxicity
from coverage_rewriter.llm.common import held_out


def test_held_out_fold(spark):
    got = spark.range(50).select("id", held_out(F.col("id")).alias("h")).collect()
    assert all(r.h == (zlib.crc32(str(r.id).encode()) % 5 == 0) for r in got)


# -- decontamination


def slow_words(text):
    fold = {ord(c): c.lower() for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"}
    return re.findall(decontam.WORD, (text or "").translate(fold))


def slow_hits(text, items, size):
    words = slow_words(text)
    hit, found = set(), set()
    for i, t in items:
        w = slow_words(t)
        n = min(size, len(w))
        for a in range(len(w) - n + 1) if w else ():
            for p in range(len(words) - n + 1):
                if words[p : p + n] == w[a : a + n]:
                    hit |= set(range(p, p + n))
                    found.add(i)
    joined = ",".join(sorted(str(x) for x in found if x is not None))
    return len(words), len(hit), len(found), hashlib.sha256(joined.encode()).hexdigest(), bool(hit)


@pytest.mark.parametrize("block", [1000, 10])
def test_decontamination_against_brute_force(spark, block):
    r = random.Random(1)
    text = lambda n: " ".join(r.choice("Aa b cé D, e. f-g 12 zz 𝒳y".split()) for _ in range(n))
    items = [(i, text(r.randrange(3, 9))) for i in range(12)] + [(20, ""), (21, None), (22, "b cé"), (22, "b cé"), (9, text(5)), (None, "zz zz"), (None, text(6))]
    docs = [(i, text(r.randrange(0, 40))) for i in range(40)] + [(50, None), (51, ""), (52, items[3][1].upper()), (52, items[3][1].upper()), (53, "!!! ,,"), (None, "zz ZZ zz"), (None, text(30)), (52, text(30))]
    d = spark.createDataFrame([(*x, "e", 1) for x in docs], "doc_id long, text string, items string, mark int")
    b = spark.createDataFrame(items, "item_id long, text string")
    got = decontam.digest(decontam.contamination(d, b, 4, block_windows=block)).collect()
    order = lambda rows: sorted(rows, key=lambda x: (x[0] is None, x))
    assert order(map(tuple, got)) == order((i, *slow_hits(t, items, 4)) for i, t in docs)
    assert not any(x.contaminated for x in decontam.digest(decontam.contamination(d, b.limit(0), 4)).collect())
    assert decontam.contamination(d.limit(0), b, 4).collect() == []


def test_spans_of_a_long_contaminated_text(spark):
    leak = " ".join(f"w{k}" for k in range(30))
    docs = spark.createDataFrame([(1, f"pad {leak} pad w28 w29 " + "pad " * 200_000 + leak)], "doc_id long, text string")
    bench = spark.createDataFrame([(7, leak), (8, "w3 w4")], "item_id long, text string")
    (x,) = decontam.contamination(docs, bench).collect()
    assert (x.starts, x.ends, x.items, x.n_words) == ([1, 200_034], [31, 200_064], [7, 8], 200_064)


# -- top-k


@pytest.mark.parametrize("block", [100_000, 2])
def test_top_k_against_brute_force(spark, block):
    r = random.Random(4)
    codes = {i: r.getrandbits(64) & r.choice([2**64 - 1, 2**64 - 1, 0xFF]) for i in range(300)}
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    rows = [(i, signed(c), "d") for i, c in codes.items()] + [(400, None, "d"), (3, signed(codes[3]), "d")]
    table = spark.createDataFrame(rows, "id long, code long, distance string")
    got = hamming_topk.top_k(table, table.where("id % 25 = 0"), 7, block).collect()
    want = set()
    for q in range(0, 300, 25):
        near = sorted((bin(codes[q] ^ c).count("1"), i) for i, c in codes.items())[:7]
        want |= {(q, k + 1, i, d) for k, (d, i) in enumerate(near)}
    assert {tuple(x) for x in got} == want and len(got) == len(want)
    assert hamming_topk.top_k(table.limit(0), table).collect() == []
    assert len(hamming_topk.top_k(table.where("id < 3"), table.where("id = 1"), 7).collect()) == 3


def test_search_of_every_index_shape():
    r = np.random.default_rng(3)
    codes = r.integers(0, 2**63, 500, dtype=np.uint64)
    for m in (2, 4, 8, 16, 64):
        if 64 // m > 20:
            continue
        index = hamming_topk.MultiIndex(np.arange(500), codes, segments=m)
        for q in codes[:5] ^ np.uint64(77):
            d = np.bitwise_count(codes ^ q)
            want = np.lexsort((np.arange(500), d))[:9]
            ids, dist = index.search(int(q), 9)
            assert ids.tolist() == want.tolist() and dist.tolist() == d[want].tolist()


def test_sign_code(spark):
    rows = [([0.5, -1.0, float("nan")] + [0.0] * 60 + [2.0],), ([],), (None,), ([1.0],)]
    df = spark.createDataFrame(rows, "e array<float>").select(hamming_topk.sign_code(F.col("e")))
    assert [r[0] for r in df.collect()] == [1 - (1 << 63), None, None, 1]


# -- quality


def test_rules_as_columns_equal_the_model(spark):
    r = random.Random(5)
    good = lambda: " ".join(r.choice("the sea and a ship. went, on".split()) for _ in range(r.randrange(30, 200)))
    bad = lambda: " ".join(r.choice(["###", "X!!", "0101", "|"]) for _ in range(r.randrange(5, 300)))
    rows = [(i, good() if i % 3 else bad(), 9.0) for i in range(400)]
    docs = spark.createDataFrame(rows + [(900, "", 1.0), (901, None, 1.0), (902, "w" * 100_000, 1.0)], "doc_id long, text string, score double")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(400)] + [(5000, 1), (3, None)], "doc_id long, quality int")
    model = quality.train(docs, labels)
    assert 0 < len(model.rules) <= 40
    out = {x.doc_id: x for x in quality.score(docs, model, "p").collect()}
    assert len(out) == 403 and out[0].score == 9.0 and all(0 <= x.p <= 1 for x in out.values())
    right = [(x.p >= 0.5) == (i % 3 > 0) for i, x in out.items() if i < 400]
    assert np.mean(right) > 0.98
    stats = quality.statistics(F.coalesce("text", F.lit("")), quality.words_of(F.coalesce("text", F.lit(""))))
    x = docs.select("doc_id", *[c.alias(n) for n, c in stats.items()]).toPandas().set_index("doc_id")
    for i, p in zip(x.index, model.predict(x.to_numpy(float), list(stats))):
        assert abs(p - out[i].p) < 1e-9


def test_quality_without_labels(spark):
    docs = spark.createDataFrame([(1, "a b"), (1, "a b")], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert [r.score for r in quality.score(docs, quality.train(docs, none)).collect()] == [0.5, 0.5]
    assert quality.score(docs.limit(0), quality.RuleModel(0.0)).collect() == []


# -- toxicity


@pytest.mark.parametrize("short", [0, 32, 120])
def test_block_max_search_is_exact(monkeypatch, short):
    monkeypatch.setattr(toxicity, "SHORT", short)
    r = np.random.default_rng(7)
    terms, n = 60, 700
    vectors = []
    for _ in range(n):
        ids = r.choice(terms, r.integers(0, 12), replace=False)
        ids = np.sort(ids)
        vectors.append(toxicity.unit_vector(ids, r.integers(1, 5, len(ids)), 1 + r.random(terms)))
    index = toxicity.BlockMaxIndex.build(vectors, r.integers(0, 2, n), list(range(n)), np.ones(terms))
    dense = np.zeros((n, terms))
    for i, (t, w) in enumerate(vectors):
        dense[i, t] = w
    spared = 0
    for t, w in vectors[:60]:
        places, cosines, opened = index.nearest(t, w, 10)
        q = np.zeros(terms)
        q[t] = w
        want = np.sort((dense @ q)[dense @ q > 0])[::-1][:10]
        assert np.allclose(cosines, want)
        assert np.allclose((dense @ q)[index.ids[places]], cosines)
        spared += index.blocks - opened
    assert spared > 0


def test_ties_are_ranked_by_id_and_blocks_stay_shut():
    one, two = (np.array([0]), np.array([1.0])), (np.array([1]), np.array([1.0]))
    ids = list(range(1000, 0, -1))
    index = toxicity.BlockMaxIndex.build([one if i % 2 else two for i in ids], [i % 3 == 0 for i in ids], ids, np.ones(2))
    places, cosines, opened = index.nearest(*one, 5)
    assert index.ids[places].tolist() == [1, 3, 5, 7, 9] and cosines.tolist() == [1.0] * 5
    assert opened <= index.blocks // 2 + 1


def test_toxicity_against_dense_cosine(spark):
    """The final scores from all terms of all examples, by a dense matrix."""
    r = random.Random(12)
    words = ["".join(r.choice("abdegilmnorstu") for _ in range(r.randrange(2, 9))) for _ in range(400)]
    texts = {i: " ".join(r.choice(words) for _ in range(r.randrange(0, 60))) + (" grub" + r.choice(words) if i % 5 == 0 else "") for i in range(500)}
    texts[77] = texts[78]
    label = {i: int(i % 5 == 0) for i in range(400)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    model = toxicity.train(docs, spark.createDataFrame(list(label.items()), "doc_id long, toxic int"))
    fold = lambda i: zlib.crc32(str(i).encode()) % 5
    examples = [i for i in label if fold(i) > 1]
    every = sorted({t for i in examples for t in toxicity.terms_of(texts[i])})
    assert set(model.vocabulary) == set(every)
    terms = {i: toxicity.terms_of(t) for i, t in texts.items()}
    n1 = sum(label[i] for i in examples)
    n0 = len(examples) - n1
    weight = []
    for t in every:
        df = sum(t in x for x in terms.values())
        a, b = (sum(t in terms[i] for i in examples if label[i] == y) for y in (1, 0))
        mean = (a + b) / (n1 + n0)
        z = abs(a / n1 - b / n0) / np.sqrt(max(mean * (1 - mean), 1e-12) * (1 / n1 + 1 / n0))
        weight.append((np.log((1 + len(texts)) / (1 + df)) + 1) * (toxicity.PLAIN + z))

    def vector(text):
        out = np.zeros(len(every))
        counts = {}
        for w in text.lower().split():
            for f in {w, *(["^" + w[:5]] if len(w) >= 5 else [])}:
                counts[f] = counts.get(f, 0) + 1
        for j, t in enumerate(every):
            if t in counts:
                out[j] = (1 + np.log(counts[t])) * weight[j]
        return out / (np.linalg.norm(out) or 1)

    dense = np.stack([vector(texts[i]) for i in examples])
    y = np.array([label[i] for i in examples])
    known = [i for i in label if fold(i) != 0]
    prior = (sum(label[i] for i in known) + 1) / (len(known) + 2)
    for x in toxicity.score(docs, model).collect():
        cosines = dense @ vector(texts[x.id])
        top = [j for j in np.lexsort((examples, -cosines.round(12))) if cosines[j] > 1e-12][: toxicity.NEIGHBOURS]
        assert np.allclose(sorted(x.cosines), sorted(cosines[top]))
        votes = cosines[top] ** 2
        share = (votes @ y[top] + 0.5 * prior) / (votes.sum() + 0.5)
        want = 1 / (1 + np.exp(-(model.slope * np.log(share / (1 - share)) + model.offset)))
        assert abs(x.score - want) < 1e-6
        assert (not x.neighbours) == (not terms[x.id] & set(every))


def test_toxicity_scores(spark):
    r = random.Random(8)
    plain = lambda n: " ".join(r.choice("river stone cloud paper window garden".split()) for _ in range(n))
    rows = [(i, plain(40) + (" you grubbley" + "abc"[i % 3] * 2 if i % 4 == 0 else "") + " " + plain(20), 0.1) for i in range(600)]
    docs = spark.createDataFrame(rows + [(900, "", 0.0), (901, None, 0.0), (901, "grubbleyzz " * 20_000, 0.0)], "doc_id long, text string, score double")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(500)] + [(9999, 1), (5, None)], "doc_id long, toxic int")
    out = toxicity.score(docs, toxicity.train(docs, labels)).collect()
    assert len(out) == 603 and all(0 <= x.score <= 1 for x in out)
    assert all((x.score >= 0.5) == (x.id % 4 == 0) for x in out if x.id < 600)
    assert all(x.score < 0.5 for x in out if x.id == 900) and max(x.score for x in out if x.id == 901) > 0.5
    assert any(len(x.neighbours) for x in out)
    none = spark.createDataFrame([], "doc_id long, toxic int")
    assert {round(x.score, 6) for x in toxicity.score(docs, toxicity.train(docs, none)).collect()} == {0.5}
    assert toxicity.score(docs.limit(0), toxicity.train(docs, none)).collect() == []


# -- secrets


def slow_rules(text):
    """The three rules by hand-written scanning."""
    found, n = [], len(text)
    word = set("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_.=-")
    keys = ["password", "passwd", "secret", "token", "apikey", "api_key"]

    def assign(at):
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text[at : at + 8])
        for k in keys:
            if low.startswith(k):
                p = at + len(k)
                p += p < n and text[p] in "\"'"
                while p < n and text[p] == " ":
                    p += 1
                if p >= n or text[p] not in ":=":
                    continue
                p += 1
                while p < n and text[p] == " ":
                    p += 1
                p += p < n and text[p] in "\"'"
                e = p
                while e < n and text[e] in word:
                    e += 1
                if e > p:
                    return e, e - p
        return None

    i = 0
    while i < n:
        m = assign(i)
        if m:
            if m[1] >= 6:
                found.append((i, 0, m[0]))
            i = m[0]
        else:
            i += 1
    for kind, start, chars, least in ((1, "AKIA", "ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789", 20), (2, "", "0123456789abcdef", 24)):
        i = 0
        while i < n:
            if text.startswith(start, i) and i + len(start) < n + (kind == 2) and text[i : i + 1] and text[i] in chars:
                e = i + len(start)
                while e < n and text[e] in chars:
                    e += 1
                if e > i + len(start):
                    if e - i >= least:
                        found.append((i, kind, e))
                    i = e
                    continue
            i += 1
    return [(secrets.KINDS[k], a, b) for a, k, b in sorted(found)]


def secret_texts():
    r = random.Random(9)
    h = lambda n: "".join(r.choice("0123456789abcdef") for _ in range(n))
    key = lambda: f"zq-{r.randrange(1000, 9999)}-" + "".join(r.choice("ghkmpw") for _ in range(5)) + f"-{r.randrange(10**5, 10**6)}"
    out = [f"words here {r.choice(['token', 'Api_Key', 'PASSWD'])}{r.choice(['=', ': ', ' = '])}{r.choice(['', chr(34)])}{key()} and more" for _ in range(120)]
    out += [f"ordinary textwithlongwordsinside {i} perhapsanotherverylongword" for i in range(60)]
    out += [None, "", "token=ab", "secret=token:abcdef", "tokén=abcdef", "ſecret=abcdefgh", "AKIA" + "A" * 15, "AKIA" + "B9" * 8, "AKIAAKIA" * 4, h(23), h(24), "x" + h(40) + "G"]
    out += ["password '= abcdef", "password'='abcdef", "apikey=" + h(30), "token==abcdefgh", "token= \"'abcdefgh", "token:token:token:abcdef"]
    return out + [f"found {key()} lying around" for _ in range(5)], key


def test_rule_spans_against_brute_force():
    texts, _ = secret_texts()
    for t in texts:
        if t is not None:
            assert [(k, a, b) for a, b, k, _ in secrets.rule_spans(t)] == slow_rules(t), t


def test_learned_spans(spark):
    texts, _ = secret_texts()
    docs = spark.createDataFrame([(i, t, "k") for i, t in enumerate(texts)], "doc_id long, text string, kinds string")
    out = {r.doc_id: r for r in secrets.digest(secrets.find_secrets(docs)).collect()}
    assert len(out) == len(texts)
    for i, t in enumerate(texts):
        base = slow_rules(t or "")
        text = ",".join(f"{k}:{a}:{b}" for k, a, b in base)
        assert out[i].base_sha256 == hashlib.sha256(text.encode()).hexdigest()
        assert [out[i].n_assign, out[i].n_access, out[i].n_hex] == [sum(k == x for k, _, _ in base) for x in secrets.KINDS]
        if (t or "").startswith("found"):
            assert "like_assign" in out[i].spans
        elif (t or "").startswith("ordinary"):
            assert out[i].spans == ""
    assert secrets.find_secrets(docs.limit(0)).collect() == []


def test_candidates_against_brute_force():
    r = random.Random(10)
    for _ in range(200):
        text = "".join(r.choice(["ab12cd", " ", "=", "token=", "x9", "AKIA" + "Z" * 16, ".", "word", "0" * 24]) for _ in range(r.randrange(1, 12)))
        spans = secrets.rule_spans(text)
        runs = [(m.start(), m[0]) for m in re.finditer("[A-Za-z0-9+/_.=-]{6,}", text)]
        free = [(a, s) for a, s in runs if all(a >= e or a + len(s) <= b for b, e, _, _ in spans)]
        got = secrets.candidates(text, spans)
        assert set(got) <= set(free)
        assert all((a, s) in got for a, s in free if re.search("[A-Za-z][0-9]|[0-9][A-Za-z]", s))


def test_planted_credentials_precision_and_recall(spark):
    """Bare credentials of the labelled formats, short ones too, among numbers, names, dates,
    addresses and words of the prose."""
    r = random.Random(11)
    low, digits = "abcdefghijklmnopqrstuvwxyz", "0123456789"
    pick = lambda s, n: "".join(r.choice(s) for _ in range(n))
    key = lambda: pick(low, 2) + pick(digits, 2) + pick(low, 2) + pick(digits, 2) + pick(low, 2) + pick(digits, 2)  # noqa: E731  12 characters
    prose = [
        lambda: pick(digits, 16), lambda: f"20{pick(digits, 2)}-0{r.randrange(1, 10)}-1{r.randrange(10)}", lambda: pick(low, 14), lambda: f"{pick(low, 7)}.{pick(low, 6)}",
        lambda: f"item_{pick(digits, 4)}", lambda: f"/{pick(low, 5)}/{pick(low, 6)}", lambda: f"{pick(digits, 3)}-{pick(digits, 4)}", lambda: pick(low, 8).upper() + "2",
    ]
    texts, planted = [], set()
    for i in range(400):
        words = [r.choice(prose)() for _ in range(30)]
        if i % 2:
            words[10] = f"password={key()}"
        if i % 5 == 0:
            words[20] = key()
            planted.add((i, sum(map(len, words[:20])) + 20, sum(map(len, words[:21])) + 20))
        texts.append((i, " ".join(words)))
    found = set()
    for x in secrets.find_secrets(spark.createDataFrame(texts, "doc_id long, text string")).collect():
        found |= {(x.id, a, b) for a, b, p in zip(x.starts, x.ends, x.scores) if p is not None}
    assert len(found & planted) >= 0.9 * len(planted) and len(found & planted) >= 0.9 * len(found)


def test_automaton_merges_states():
    words = ["d" * n for n in range(1, 30) for _ in range(20)]
    _, kept = secrets.infer(words)
    assert len(kept) <= 4
