"""Toxicity scores from the nearest labelled examples by exact TF-IDF cosine.

Terms are words and their first five letters, so that inflected forms of an
abusive stem meet. Every term of the examples counts, none is left out. A term weighs its
sublinear frequency times its IDF over all documents, scaled by how surely the examples
tell that it goes with one of the labels: else the many words of a long text that say
nothing would outweigh the few that do.

The examples' unit vectors stand in an inverted index: a term's list is cut into blocks of
examples, and each part knows its largest weight. For a text, short lists are read whole;
what they give and the largest weights of the long lists' parts bound the cosine per block.
Blocks are opened by falling bound, twice as many each time, and the search ends when the
k-th best exact cosine is above the next bound. The k nearest are exact; the long lists'
parts in all other blocks are never read. Neighbouring examples share a language and a
heavy term, which keeps the bounds of far blocks low.
Distance-weighted votes are calibrated on labelled rows that are no examples.

The index has a bounded size (that of the examples), is broadcast once, and the corpus is
scored in one pass without a shuffle.

Null texts read as empty. A text without any word of an example has no neighbour and gets
the calibrated score of no evidence. Labels that are null or lack a document teach nothing;
with no usable label all scores are 0.5 shrunk to the share of 1s. Repeated rows each get
a score; of rows that share an id and its label, the examples take each text once. Equal
cosines are ranked by the examples' ids. Extra columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import full_text, held_out, written

#: Bounds of the labelled sample: examples of label 0 and of label 1, rows for calibration.
#: What is fine comes in more varieties than what is not.
MAX_EXAMPLES = (1_600, 600)
MAX_CALIBRATION = 4_000
#: Weight of a term that tells nothing, in standard deviations of the labels' difference.
PLAIN = 0.5
#: Letters of a word's beginning that is a term as well.
STEM = 5
BLOCK = 64
#: Lists of no more postings are read whole.
SHORT = 256
#: Blocks that are opened first; each further step opens twice as many.
HEAD = 4
NEIGHBOURS = 15

_WORD = re.compile(r"[^\W\d_]+")
_KNOWN_LIMIT = 300_000
#: Terms whose document frequencies travel together.
_CHUNK = 1_024


def terms_of(text: str) -> set[str]:
    """Words of letters, lower-cased, and their beginnings (marked ``^``)."""
    words = set(_WORD.findall(text.lower()))
    return words | {"^" + w[:STEM] for w in words if len(w) >= STEM}


class _Words(dict):
    """Word -> the numbers of its terms, filled as words come."""

    def __init__(self, vocabulary: dict[str, int]):
        self.whole = {t: i for t, i in vocabulary.items() if t[0] != "^"}
        self.stems = {t[1:]: i for t, i in vocabulary.items() if t[0] == "^"}

    def __missing__(self, word: str) -> tuple[int, ...]:
        whole, stem = self.whole.get(word), self.stems.get(word[:STEM])  # a shorter word is no stem
        ids = (() if stem is None else (stem,)) if whole is None else (whole,) if stem is None else (whole, stem)
        if len(self) < _KNOWN_LIMIT:
            self[word] = ids
        return ids


class Vectors:
    """Text -> term numbers, in order, and counts over a fixed vocabulary."""

    def __init__(self, vocabulary: dict[str, int]):
        self.words = _Words(vocabulary)

    def terms(self, text: str) -> list[int]:
        found = map(self.words.__getitem__, set(_WORD.findall(text.lower())))
        return list(set(chain.from_iterable(found)))

    def counts(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        seen = Counter(_WORD.findall(text.lower()))
        found = list(map(self.words.__getitem__, seen))
        ids = np.array(list(chain.from_iterable(found)), np.int64)
        times = np.repeat(np.fromiter(seen.values(), np.int64, len(seen)), np.fromiter(map(len, found), np.int64, len(found)))
        ids, at = np.unique(ids, return_inverse=True)  # words share their beginnings
        return ids, np.bincount(at, times, len(ids)).astype(np.int64)


def unit_vector(ids: np.ndarray, counts: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sublinear TF times the terms' weights, scaled to length one."""
    w = (1 + np.log(counts)) * weight[ids]
    norm = np.sqrt(w @ w)
    return (ids, w / norm) if norm > 0 else (ids[:0], w[:0])


def _ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The concatenated ranges start, start + 1, ... of the given sizes."""
    if not len(sizes):
        return np.empty(0, np.int64)
    return np.repeat(starts - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes) + np.arange(sizes.sum())


@dataclass
class BlockMaxIndex:
    """Postings by term, in order of the examples' places, cut into blocks of places.

    A list of over ``SHORT`` postings stands in parts, one per block, written out with a
    place for each example of the block, and with the part's largest weight; shorter ones
    cost less to read than to bound."""

    weight: np.ndarray  # of each term, before scaling to unit length
    labels: np.ndarray  # of the examples, by place
    ids: np.ndarray
    start: np.ndarray  # term -> its first posting
    place: np.ndarray
    value: np.ndarray
    long: np.ndarray  # term -> its row in the two below, or -1
    parts: np.ndarray  # block, row, place in the block -> weight
    most: np.ndarray  # row, block -> the largest weight there

    @classmethod
    def build(cls, vectors: list[tuple[np.ndarray, np.ndarray]], labels, ids, weight: np.ndarray) -> BlockMaxIndex:
        labels, ids = np.asarray(labels, float), np.asarray(ids, np.int64)
        held = np.bincount(np.concatenate([np.empty(0, np.int64), *(t for t, _ in vectors)]), minlength=len(weight))
        # the commonest term of an example tells its language, the heaviest what it is about
        common = [int(t[held[t].argmax()]) if len(t) else -1 for t, _ in vectors]
        heavy = [int(t[w.argmax()]) if len(t) else -1 for t, w in vectors]
        order = sorted(range(len(vectors)), key=lambda i: (common[i], heavy[i], labels[i], ids[i]))
        term = np.concatenate([np.empty(0, np.int64), *(vectors[i][0] for i in order)])
        value = np.concatenate([np.empty(0), *(vectors[i][1] for i in order)])
        place = np.repeat(np.arange(len(order), dtype=np.int32), [len(vectors[i][0]) for i in order])
        by_term = np.argsort(term, kind="stable")
        term, value, place = term[by_term], value[by_term], place[by_term]
        start = np.searchsorted(term, np.arange(len(weight) + 1))
        blocks = -(-len(order) // BLOCK)
        rows = np.flatnonzero(held > SHORT)
        long = np.full(len(weight), -1, np.int32)
        long[rows] = np.arange(len(rows))
        parts = np.zeros((blocks, len(rows), BLOCK))
        listed = long[term] >= 0
        parts[place[listed] // BLOCK, long[term[listed]], place[listed] % BLOCK] = value[listed]
        most = parts.max(2).T.copy() if parts.size else np.zeros((len(rows), blocks))
        return cls(weight, labels[order], ids[order], start, place, value, long, parts, most)

    @property
    def blocks(self) -> int:
        return -(-len(self.ids) // BLOCK)

    def nearest(self, terms: np.ndarray, weights: np.ndarray, k: int = NEIGHBOURS) -> tuple[np.ndarray, np.ndarray, int]:
        """Places and cosines of the k nearest examples with a positive cosine, exact, and
        how many blocks were opened for them."""
        places, cosines, opened = np.empty(0, np.int64), np.empty(0), 0
        if not len(terms) or not len(self.ids):
            return places, cosines, opened
        row = self.long[terms]
        few, many, heavy = terms[row < 0], row[row >= 0], weights[row >= 0]
        scores = self._added(self.start[few], self.start[few + 1], weights[row < 0])
        bounds = heavy @ self.most[many] + np.maximum.reduceat(scores, np.arange(0, len(scores), BLOCK))
        bounds = bounds * (1 + 1e-9)  # rounding must not shut a block that holds a neighbour
        order = np.argsort(-bounds, kind="stable")
        order = order[bounds[order] > 0]
        step = HEAD
        while opened < len(order):
            now = order[opened : opened + step]
            if len(cosines) == k:
                now = now[bounds[now] >= cosines[-1]]
            if not len(now):
                break
            more = np.concatenate([heavy @ self.parts[b].take(many, 0) for b in now.tolist()])
            some = (now[:, None] * BLOCK + np.arange(BLOCK)).ravel()
            more, some = more[some < len(scores)], some[some < len(scores)]
            total = (scores[some] + more).round(12)  # so that sums in other orders are ties
            new = total > 0 if len(cosines) < k else total >= cosines[-1]
            places, cosines = self._best(np.concatenate((places, some[new])), np.concatenate((cosines, total[new])), k)
            opened, step = opened + len(now), 2 * step
        return places, cosines, opened

    def _added(self, lo: np.ndarray, hi: np.ndarray, weights: np.ndarray) -> np.ndarray:
        """Sums over the examples of the postings lo..hi, each run with its weight."""
        post = _ranges(lo, hi - lo)
        return np.bincount(self.place[post], np.repeat(weights, hi - lo) * self.value[post], len(self.ids))

    def _best(self, places: np.ndarray, cosines: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cosines) > k:
            near = cosines >= np.partition(cosines, len(cosines) - k)[len(cosines) - k]
            places, cosines = places[near], cosines[near]
        keep = np.lexsort((self.ids[places], -cosines))[:k]
        return places[keep], cosines[keep]


@dataclass
class ToxicityModel:
    vocabulary: dict[str, int]
    index: BlockMaxIndex
    prior: float
    slope: float = 1.0
    offset: float = 0.0

    def evidence(self, vectors: Vectors, text: str) -> tuple[float, np.ndarray, np.ndarray, int]:
        """Log odds of the smoothed vote, the neighbours' ids and cosines, blocks opened."""
        terms, weights = unit_vector(*vectors.counts(text), self.index.weight)
        places, cosines, opened = self.index.nearest(terms, weights)
        votes = cosines**2  # distance weight
        share = (votes @ self.index.labels[places] + 0.5 * self.prior) / (votes.sum() + 0.5)
        return math.log(share / (1 - share)), self.index.ids[places], cosines, opened

    def probability(self, odds: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * odds + self.offset, -30, 30)))


def _vocabulary(sample: DataFrame) -> pa.Table:
    """(term, a, b): every term of the examples and in how many of each label it stands."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = Counter(), Counter()
        for batch in batches:
            for y, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                (a if y else b).update(terms_of(text))
        terms = list(a | b)
        yield pa.RecordBatch.from_pydict(
            {"term": pa.array(terms, pa.string()), "a": pa.array([a[t] for t in terms], pa.int64()), "b": pa.array([b[t] for t in terms], pa.int64())}
        )

    counts = sample.where("use = 0").select("y", "text").mapInArrow(work, "term string, a long, b long")
    return counts.groupBy("term").agg(F.sum("a").alias("a"), F.sum("b").alias("b")).toArrow().sort_by("term")


def document_frequencies(docs: DataFrame, vocabulary: dict[str, int], text: str = "text") -> tuple[np.ndarray, int]:
    """In how many of all documents each term occurs, and how many documents there are. A
    task sends its counts in chunks of terms, and the chunks are added up where they meet."""
    held = docs.sparkSession.sparkContext.broadcast(vocabulary)
    size = len(vocabulary)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vectors = Vectors(held.value)
        df = np.zeros(size + 1, np.int64)  # the last place counts the rows
        for batch in batches:
            for t in batch.column(0).to_pylist():
                df[vectors.terms(t)] += 1
            df[size] += batch.num_rows
        starts = [s for s in range(0, size + 1, _CHUNK) if df[s : s + _CHUNK].any()]
        kind = "<i4" if df[size] < 1 << 31 else "<i8"
        yield pa.RecordBatch.from_arrays(
            [pa.array(starts, pa.int64()), pa.array([df[s : s + _CHUNK].astype(kind).tobytes() for s in starts], pa.binary()), pa.array([int(kind[2])] * len(starts), pa.int32())],
            names=["start", "counts", "width"],
        )

    def add(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(min(_CHUNK, size + 1 - key[0].as_py()), np.int64)
        for batch in batches:
            for counts, width in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                total += np.frombuffer(counts, f"<i{width}")
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int64()), pa.array([total.tobytes()], pa.binary())], names=["start", "counts"])

    counted = docs.select(full_text(text).alias("t")).mapInArrow(work, "start long, counts binary, width int")
    out = np.zeros(size + 1, np.int64)
    for r in counted.groupBy("start").applyInArrow(add, "start long, counts binary").toLocalIterator():  # one row per chunk of the vocabulary
        part = np.frombuffer(r.counts, np.int64)
        out[r.start : r.start + len(part)] = part
    return out[:size], int(out[size])


def term_weights(a: np.ndarray, b: np.ndarray, positives: int, negatives: int, df: np.ndarray, total: int) -> np.ndarray:
    """IDF over all documents, times ``PLAIN`` plus the signed root of chi square (its size)
    of the term's shares in the two labels."""
    n1, n0 = max(positives, 1), max(negatives, 1)
    mean = (a + b) / (n1 + n0)
    z = (a / n1 - b / n0) / np.sqrt(np.maximum(mean * (1 - mean), 1e-12) * (1 / n1 + 1 / n0))
    told = np.abs(z) if positives and negatives else 0.0
    return (np.log((1 + total) / (1 + df)) + 1) * (PLAIN + told)


def train(
    docs: DataFrame, labels: DataFrame, target: str = "toxic", text: str = "text", id: str = "doc_id"
) -> ToxicityModel:
    """Fit on a bounded sample outside the held-out fold: the least ids by hash, at most
    ``MAX_EXAMPLES`` of each label as examples and ``MAX_CALIBRATION`` rows, as they
    come, for calibration (fold 1 of the ids' crc32 mod 5)."""
    known = labels.where(~held_out(F.col(id)) & F.col(target).isNotNull()).select(
        F.col(id).cast("long").alias("id"), (F.col(target) > 0).cast("long").alias("y")
    )
    fold = F.crc32(F.col("id").cast("string").cast("binary")) % 5 == 1
    by_hash = lambda d, n: d.distinct().orderBy(F.xxhash64("id"), "id", "y").limit(n)
    parts = [by_hash(known.where(~fold & (F.col("y") == v)), most).withColumn("use", F.lit(0)) for v, most in enumerate(MAX_EXAMPLES)]
    parts.append(by_hash(known.where(fold), MAX_CALIBRATION).withColumn("use", F.lit(1)))
    wanted = parts[0].unionByName(parts[1]).unionByName(parts[2])
    texts = docs.select(F.col(id).cast("long").alias("id"), full_text(text).alias("text"))
    # ids may repeat in the documents: of each label and id one text stays, so the bounds hold
    sample = written(texts.join(F.broadcast(wanted), "id").groupBy("id", "y", "use").agg(F.min("text").alias("text")), "labelled")
    shares = {(r.use, r.y): r.n for r in sample.groupBy("use", "y").agg(F.count(F.lit(1)).alias("n")).collect()}
    seen = {v: sum(n for (_, y), n in shares.items() if y == v) for v in (0, 1)}
    found = _vocabulary(sample)
    vocabulary = {t: i for i, t in enumerate(found["term"].to_pylist())}
    df, total = document_frequencies(docs, vocabulary, text) if vocabulary else (np.empty(0), 0)
    weight = term_weights(found["a"].to_numpy(), found["b"].to_numpy(), shares.get((0, 1), 0), shares.get((0, 0), 0), df, total)
    held = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vectors = Vectors(held.value)
        for batch in batches:
            bags = [vectors.counts(t) for t in batch.column(2).to_pylist()]
            ints = pa.list_(pa.int32())
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:2], pa.array([a for a, _ in bags], ints), pa.array([b for _, b in bags], ints)],
                names=["id", "y", "terms", "counts"],
            )

    # at most sum(MAX_EXAMPLES) rows
    rows = sample.where("use = 0").select("id", "y", "text").mapInArrow(work, "id long, y long, terms array<int>, counts array<int>").toArrow()
    rows = rows.sort_by([("id", "ascending"), ("y", "ascending")])
    bags = zip(rows["terms"].to_pylist(), rows["counts"].to_pylist())
    vectors = [unit_vector(np.array(t, np.int64), np.array(n, np.int64), weight) for t, n in bags]
    index = BlockMaxIndex.build(vectors, rows["y"].to_numpy(), rows["id"].to_numpy(), weight)
    model = ToxicityModel(vocabulary, index, (seen[1] + 1) / (seen[0] + seen[1] + 2))
    if seen[0] and seen[1]:
        odds = score(sample.where("use = 1"), model, "text", "id", "y").select("odds", "y").toArrow()
        _calibrate(model, odds["odds"].to_numpy(), odds["y"].to_numpy().astype(float))
    return model


def _calibrate(model: ToxicityModel, odds: np.ndarray, y: np.ndarray) -> None:
    """Logistic fit of the label on the vote's log odds (Newton steps, light ridge)."""
    if len(set(y)) < 2:
        return
    order = np.lexsort((y, odds))  # rows come in any order; sums do not depend on it
    odds, y = odds[order], y[order]
    x = np.stack([odds, np.ones(len(odds))], 1)
    w = np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        hess = (x * (p * (1 - p))[:, None]).T @ x + 0.05 * np.eye(2)
        step = np.linalg.solve(hess, x.T @ (y - p) - 0.05 * (w - [1.0, 0.0]))
        w = w + np.clip(step, -1, 1)
        if np.abs(step).max() < 1e-9:
            break
    model.slope, model.offset = float(max(w[0], 1e-3)), float(w[1])


def score(docs: DataFrame, model: ToxicityModel, text: str = "text", id: str = "doc_id", *keep: str) -> DataFrame:
    """(id, score, odds, neighbours, cosines, opened) and the columns to ``keep`` (longs): a
    probability, the evidence for it, and how many blocks were opened to find that."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = held.value
        vectors = Vectors(known.vocabulary)
        for batch in batches:
            found = [known.evidence(vectors, t) for t in batch.column(1).to_pylist()]
            odds = np.array([f[0] for f in found], float)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array(known.probability(odds)),
                    pa.array(odds),
                    pa.array([f[1].tolist() for f in found], pa.list_(pa.int64())),
                    pa.array([f[2].tolist() for f in found], pa.list_(pa.float64())),
                    pa.array([f[3] for f in found], pa.int32()),
                    *batch.columns[2:],
                ],
                names=["id", "score", "odds", "neighbours", "cosines", "opened", *keep],
            )

    rows = docs.select(F.col(id).cast("long").alias("id"), full_text(text).alias("text"), *[F.col(k).cast("long").alias(k) for k in keep])
    schema = "id long, score double, odds double, neighbours array<long>, cosines array<double>, opened int"
    return rows.mapInArrow(work, ", ".join([schema, *(f"{k} long" for k in keep)]))
