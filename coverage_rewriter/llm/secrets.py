"""Secret scans by grammar inference.

Three fixed rules find credentials that announce themselves. Their values are the
labelled credentials from which, per kind, a probabilistic automaton is inferred: the
prefix tree of the values is folded state by state, two states merging when their
outgoing frequencies are statistically compatible (Hoeffding bounds, all the way down).
Every other run of credential characters in the corpus is then scored by the likelihood
of its format under each automaton against how characters follow in all texts; what
passes the kind's own threshold is added to the spans.

One pass over the texts writes rule spans and candidates, both tiny next to the texts;
training and scoring read only that table. A second one counts which classes of characters
follow which. Both cover the whole corpus; the automata are fitted on a bounded sample of
distinct values.

Null texts are empty. Spans are in code points, end exclusive, and never leave a text.
Without labelled values nothing is added. Equal rows each get a row; extra columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import full_text, written

#: The rules and their kinds, in order.
KINDS = ("assign", "access", "hex")
ASSIGN = r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
LEAST = {"assign": 6, "access": 20, "hex": 24}

#: Bound on the distinct labelled values per kind.
MAX_VALUES = 1_000

# letters of the keywords stand in either case; nothing but ASCII folds
_ASSIGN = re.compile("".join((r"(?i:password|passwd|secret|token|api_?key)", ASSIGN[ASSIGN.index(")") + 1 :])), re.ASCII)
_ACCESS = re.compile(ACCESS)
_HEX = re.compile("[0-9a-f]{%d,}" % LEAST["hex"])  # runs are maximal, so shorter ones fail whole
# what may be a credential by itself: as long as the shortest that a rule takes, and not all
# letters or all digits between hyphens and dots, as words, names, dates and numbers are
_RUN = re.compile("[A-Za-z0-9+/_.=-]{%d,}" % min(LEAST.values()))
_PLAIN = re.compile(r"[.=-]*(?:[A-Za-z]+(?:[.=-]+[A-Za-z]+)*|[0-9]+(?:[.=-]+[0-9]+)*)?[.=-]*")


def rule_spans(text: str) -> list[tuple[int, int, str, str]]:
    """(start, end, kind, value) of the rules' matches, by start and then kind."""
    found: list[tuple[int, int, int, str]] = []
    if "=" in text or ":" in text:
        for m in _ASSIGN.finditer(text):
            if len(m[1]) >= LEAST["assign"]:
                found.append((m.start(), 0, m.end(), m[1]))
    if "AKIA" in text:
        for m in _ACCESS.finditer(text):
            if len(m[0]) >= LEAST["access"]:
                found.append((m.start(), 1, m.end(), m[0]))
    for m in _HEX.finditer(text):
        found.append((m.start(), 2, m.end(), m[0]))
    return [(a, b, KINDS[k], v) for a, k, b, v in sorted(found)]


def candidates(text: str, taken: list[tuple[int, int, str, str]]) -> list[tuple[int, str]]:
    """Runs of credential characters that touch no rule span. Both come in order of their
    starts, so one sweep tells: a run is free if no span that starts before its end ends
    after its start."""
    runs, reach, n = [], 0, 0
    for m in _RUN.finditer(text):
        while n < len(taken) and taken[n][0] < m.end():
            reach, n = max(reach, taken[n][1]), n + 1
        if reach <= m.start() and not _PLAIN.fullmatch(m[0]):
            runs.append((m.start(), m[0]))
    return runs


#: Character classes: hexadecimal letters, other lower-case, upper-case, digits; the rest itself.
_CLASS = str.maketrans(
    {c: "h" for c in "abcdef"}
    | {c: "l" for c in "ghijklmnopqrstuvwxyz"}
    | {c: "U" for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"}
    | {c: "d" for c in "0123456789"}
)
SYMBOLS = "hlUd+/_.=-"
WIDTH = {"h": 6, "l": 20, "U": 26, "d": 10}
START = "^"


def shape(value: str) -> str:
    return value.translate(_CLASS)


@dataclass
class Automaton:
    """A probabilistic automaton over character classes, with its lengths' distribution."""

    moves: list[dict[str, int]]
    logs: list[dict[str, float]]
    floor: list[float]
    lengths: dict[int, float]
    rare_length: float
    threshold: float = 0.0
    background: dict[str, float] = field(default_factory=dict)

    def score(self, value: str) -> float:
        """Mean log likelihood ratio per character of format and length against the background."""
        state, total, before = 0, 0.0, START
        word = shape(value)
        for c in word:
            logs = self.logs[state]
            p = logs.get(c)
            total -= self.background[before + c]
            before = c
            if p is None:
                total += self.floor[state]
                state = self.moves[state].get(c, 0)
            else:
                total += p
                state = self.moves[state][c]
        total += self.lengths.get(len(word), self.rare_length)
        return total / max(len(word), 1)


class _Tree:
    """Prefix tree with counts: arrivals per arc and ends per state."""

    def __init__(self, words: list[str]):
        self.next: list[dict[str, int]] = [{}]
        self.arcs: list[Counter] = [Counter()]
        self.ends: list[int] = [0]
        for w in words:
            s = 0
            for c in w:
                self.arcs[s][c] += 1
                t = self.next[s].get(c)
                if t is None:
                    t = self.next[s][c] = len(self.next)
                    self.next.append({})
                    self.arcs.append(Counter())
                    self.ends.append(0)
                s = t
            self.ends[s] += 1

    def total(self, s: int) -> int:
        return self.ends[s] + self.arcs[s].total()

    def alike(self, a: int, b: int, alpha: float) -> bool:
        """Hoeffding test on ends and arcs of two states and of all states below both."""
        todo = [(a, b)]
        while todo:
            a, b = todo.pop()
            n, m = self.total(a), self.total(b)
            if not n or not m:
                continue
            bound = math.sqrt(0.5 * math.log(2 / alpha)) * (1 / math.sqrt(n) + 1 / math.sqrt(m))
            if abs(self.ends[a] / n - self.ends[b] / m) > bound:
                return False
            for c in {**self.arcs[a], **self.arcs[b]}:
                if abs(self.arcs[a][c] / n - self.arcs[b][c] / m) > bound:
                    return False
                if c in self.next[a] and c in self.next[b]:
                    x, y = self.next[a][c], self.next[b][c]
                    if x != y:
                        todo.append((x, y))
        return True

    def fold(self, a: int, b: int) -> None:
        """Add the tree below ``b`` into the graph at ``a``."""
        todo = [(a, b)]
        while todo:
            a, b = todo.pop()
            self.ends[a] += self.ends[b]
            self.arcs[a].update(self.arcs[b])
            for c, t in self.next[b].items():
                if c in self.next[a]:
                    todo.append((self.next[a][c], t))
                else:
                    self.next[a][c] = t


def infer(words: list[str], alpha: float = 0.05) -> tuple[_Tree, list[int]]:
    """Merge compatible states breadth-first; returns the graph and its kept states."""
    tree = _Tree(words)
    kept, seen = [0], {0}
    fringe = [(0, c) for c in sorted(tree.next[0])]
    while fringe:
        # the most travelled arc first: its state has the firmest frequencies
        fringe.sort(key=lambda x: (-tree.total(tree.next[x[0]][x[1]]), x))
        parent, c = fringe.pop(0)
        state = tree.next[parent][c]
        if state in seen:
            continue
        for k in kept:
            if tree.alike(k, state, alpha):
                tree.next[parent][c] = k
                tree.fold(k, state)
                break
        else:
            kept.append(state)
            seen.add(state)
        fringe = [(k, s) for k in kept for s in tree.next[k] if tree.next[k][s] not in seen]
    return tree, kept


def fit_automaton(values: list[str], background: dict[str, float], least_values: int = 20) -> Automaton | None:
    """Automaton of the values; a fifth of them sets the threshold."""
    values = sorted(set(values))
    if len(values) < least_values:
        return None
    held, words = values[::5], [shape(v) for i, v in enumerate(values) if i % 5]
    tree, kept = infer(words)
    number = {s: i for i, s in enumerate(kept)}
    moves, logs, floor = [], [], []
    for s in kept:
        n = tree.arcs[s].total() + 1e-9
        spread = len(SYMBOLS) * 0.01
        moves.append({c: number[t] for c, t in tree.next[s].items()})
        logs.append({c: math.log((tree.arcs[s][c] + 0.01) / (n + spread) / WIDTH.get(c, 1)) for c in tree.next[s]})
        floor.append(math.log(0.01 / (n + spread) / 10))
    sizes = Counter(map(len, words))
    lengths = {k: math.log((n + 0.1) / (len(words) + 1)) for k, n in sizes.items()}
    model = Automaton(moves, logs, floor, lengths, math.log(0.1 / (len(words) + 1)), background=background)
    scores = sorted(model.score(v) for v in held)
    model.threshold = max(0.0, scores[len(scores) // 20])
    return model


def scan(docs: DataFrame, text: str = "text", id: str = "doc_id") -> DataFrame:
    """(id, starts, ends, kinds, values, run_starts, runs): rule spans and candidates."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ints, strings = pa.list_(pa.int64()), pa.list_(pa.string())
        for batch in batches:
            cols: list[list] = [[] for _ in range(6)]
            for t in batch.column(1).to_pylist():
                spans = rule_spans(t)
                runs = candidates(t, spans)
                for col, got in zip(cols, ([x[0] for x in spans], [x[1] for x in spans], [x[2] for x in spans],
                                           [x[3] for x in spans], [a for a, _ in runs], [s for _, s in runs])):
                    col.append(got)
            kinds = (ints, ints, strings, strings, ints, strings)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds))],
                names=["id", "starts", "ends", "kinds", "values", "run_starts", "runs"],
            )

    rows = docs.select(F.col(id).cast("long").alias("id"), full_text(text).alias("text"))
    return rows.mapInArrow(
        work,
        "id long, starts array<long>, ends array<long>, kinds array<string>, values array<string>, "
        "run_starts array<long>, runs array<string>",
    )


_CODES = np.zeros(256, np.uint8)  # a byte's class in START + SYMBOLS; other characters are START
for _c, _class in _CLASS.items():
    _CODES[_c] = (START + SYMBOLS).index(_class)
for _c in "+/_.=-":
    _CODES[ord(_c)] = (START + SYMBOLS).index(_c)


def background_of(docs: DataFrame, text: str = "text") -> dict[str, float]:
    """Log probability of a character of each class after one of another (or of none) in all
    texts of the corpus. Words, numbers and addresses of the prose are told from
    credentials by how their classes follow each other."""
    width = len(START + SYMBOLS)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(width * width, np.int64)
        for batch in batches:
            # a space between texts, so that nothing follows across them
            data = pc.binary_join(pa.ListArray.from_arrays([0, batch.num_rows], batch.column(0)), " ")[0].as_buffer()
            code = _CODES[np.frombuffer(data, np.uint8)]
            for lo in range(0, len(code), 1 << 22):
                part = code[max(lo - 1, 0) : lo + (1 << 22)].astype(np.int64)
                seen += np.bincount(part[:-1] * width + part[1:], minlength=width * width)
            if len(code):
                seen[code[0]] += 1
        some = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(seen[some])], names=["c", "n"])

    got = docs.select(full_text(text).alias("t")).mapInArrow(work, "c long, n long").groupBy("c").agg(F.sum("n").alias("n")).collect()
    counts = np.ones(width * width)
    for r in got:  # one row per pair of classes
        counts[r.c] += r.n
    counts = counts.reshape(width, width)[:, 1:]
    logs = np.log(counts / counts.sum(1, keepdims=True))
    return {a + b: float(logs[i, j] - math.log(WIDTH.get(b, 1))) for i, a in enumerate(START + SYMBOLS) for j, b in enumerate(SYMBOLS)}


def train(scanned: DataFrame, background: dict[str, float]) -> dict[str, Automaton]:
    """One automaton per kind with enough labelled values (the least by hash, bounded)."""
    pairs = scanned.select(F.explode(F.arrays_zip("kinds", "values")).alias("p")).select("p.kinds", "p.values").distinct()
    models = {}
    for kind in KINDS:
        top = pairs.where(F.col("kinds") == kind).orderBy(F.xxhash64("values"), "values").limit(MAX_VALUES)
        model = fit_automaton([r["values"] for r in top.collect()], background)
        if model:
            models[kind] = model
    return models


def find_secrets(docs: DataFrame, text: str = "text", id: str = "doc_id") -> DataFrame:
    """(id, starts, ends, kinds, scores): rule spans (score null) and learned spans, the
    latter's kind being ``like_`` and the kind whose automaton fits best."""
    scanned = written(scan(docs, text, id), "scanned")
    held = docs.sparkSession.sparkContext.broadcast(train(scanned, background_of(docs, text)))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        models = held.value
        memo: dict[str, tuple[str, float] | None] = {}

        def judge(run: str) -> tuple[str, float] | None:
            best = None
            for kind, model in models.items():
                s = model.score(run)
                if s >= model.threshold and s > 0 and (best is None or s > best[1]):
                    best = ("like_" + kind, s)
            return best

        ints, strings, doubles = pa.list_(pa.int64()), pa.list_(pa.string()), pa.list_(pa.float64())
        for batch in batches:
            out: list[list] = [[], [], [], []]
            for a, b, k, ra, runs in zip(*(c.to_pylist() for c in batch.columns[1:])):
                spans = [(x, i, y, z, None) for i, (x, y, z) in enumerate(zip(a, b, k))]
                for start, run in zip(ra, runs):
                    if run not in memo:
                        if len(memo) > 200_000:
                            memo.clear()
                        memo[run] = judge(run)
                    if memo[run]:
                        spans.append((start, 1 << 30, start + len(run), *memo[run]))
                spans.sort(key=lambda s: s[:3])
                for col, at in zip(out, (0, 2, 3, 4)):
                    col.append([s[at] for s in spans])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(c, t) for c, t in zip(out, (ints, ints, strings, doubles)))],
                names=["id", "starts", "ends", "kinds", "scores"],
            )

    slim = scanned.select("id", "starts", "ends", "kinds", "run_starts", "runs")
    return slim.mapInArrow(
        work, "id long, starts array<long>, ends array<long>, kinds array<string>, scores array<double>"
    )


def digest(found: DataFrame) -> DataFrame:
    names = F.transform(
        F.arrays_zip("kinds", "starts", "ends", "scores"),
        lambda s: F.struct(F.concat_ws(":", s.kinds, s.starts.cast("string"), s.ends.cast("string")).alias("t"), s.scores.alias("p")),
    )
    base = F.transform(F.filter(names, lambda x: x.p.isNull()), lambda x: x.t)
    count = lambda kind: F.size(F.filter("kinds", lambda k: k == kind)).cast("long").alias(f"n_{kind}")
    return found.select(
        F.col("id").alias("doc_id"),
        *[count(k) for k in KINDS],
        F.sha2(F.array_join(base, ",").cast("binary"), 256).alias("base_sha256"),
        F.array_join(F.transform(names, lambda x: x.t), ",").alias("spans"),
    )
