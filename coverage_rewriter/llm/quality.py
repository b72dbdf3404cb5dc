"""Quality scores by a sparse rule ensemble.

Statistics of a text are Spark column expressions. On a bounded sample of labelled rows
small boosted trees are grown over them; every path from a root to a node becomes a
conjunctive rule, a lasso logistic regression keeps few of the rules, and these are
compiled back into one Spark column expression. Scoring thus is a projection: no Python,
no shuffle, no state, whatever the size of the corpus.

Null texts read as empty; empty texts have all statistics at zero and get the score that
the rules give those. Labels that are null, or of ids without a document, teach nothing.
Without usable labels, or with one class only, the score is the smoothed share of 1s.
Rows that repeat an id each get a score. Input columns of any other name are kept out.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import full_text, held_out

#: Bound on the labelled rows that training looks at (the least ids by hash are taken).
MAX_TRAINING_ROWS = 20_000


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, r"\s+"), lambda w: w != "")


def statistics(text: Column, words: Column) -> dict[str, Column]:
    """Name -> statistic of a text and its array of words, all doubles."""
    chars = F.length(text).cast("double")
    count = F.size(words).cast("double")
    per_char = lambda pattern: F.regexp_count(text, F.lit(pattern)) / F.greatest(chars, F.lit(1.0))
    lines = F.size(F.split(text, "\n")).cast("double")
    return {
        "log_chars": F.log1p(chars),
        "log_words": F.log1p(count),
        "word_length": chars / F.greatest(count, F.lit(1.0)),
        "distinct": F.size(F.array_distinct(words)) / F.greatest(count, F.lit(1.0)),
        "upper": per_char(r"\p{Lu}"),
        "digits": per_char(r"[0-9]"),
        "symbols": per_char(r"[^\p{L}\p{N}\s.,]"),
        "stops": per_char(r"[.]"),
        "commas": per_char(r","),
        "line_words": count / lines,
        "longest_run": F.greatest(F.array_max(F.transform(words, F.length)).cast("double"), F.lit(0.0)),
        "short_words": F.size(F.filter(words, lambda w: F.length(w) <= 3)) / F.greatest(count, F.lit(1.0)),
    }


@dataclass(frozen=True)
class Rule:
    """A conjunction of (statistic, is-above, threshold) with its weight."""

    terms: tuple[tuple[str, bool, float], ...]
    weight: float


@dataclass
class RuleModel:
    intercept: float
    rules: list[Rule] = field(default_factory=list)

    def column(self, stats: dict[str, Column]) -> Column:
        """The model as a Spark expression over the statistics: a probability."""
        total = F.lit(self.intercept)
        for rule in self.rules:
            tests = [(stats[n] > t) if above else (stats[n] <= t) for n, above, t in rule.terms]
            total = total + F.when(reduce(lambda a, b: a & b, tests), F.lit(rule.weight)).otherwise(F.lit(0.0))
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))

    def predict(self, x: np.ndarray, names: list[str]) -> np.ndarray:
        total = np.full(len(x), self.intercept)
        for rule in self.rules:
            total += rule.weight * _holds(rule.terms, x, names)
        return 1 / (1 + np.exp(-total))


def _holds(terms, x: np.ndarray, names: list[str]) -> np.ndarray:
    ok = np.ones(len(x), bool)
    for name, above, t in terms:
        v = x[:, names.index(name)]
        ok &= (v > t) if above else (v <= t)
    return ok


def _grow(bins, edges, names, grad, hess, depth, least, terms, rows, out, step, pred):
    """Split ``rows`` at the best gain and go on; append the paths to ``out``."""
    g, h = grad[rows].sum(), hess[rows].sum()
    best = (1e-6, None)
    if depth and len(rows) >= 2 * least:
        for j in range(bins.shape[1]):
            b = bins[rows, j]
            k = len(edges[j]) + 1
            gs, hs, ns = (np.cumsum(np.bincount(b, w, k))[:-1] for w in (grad[rows], hess[rows], None))
            ok = (ns >= least) & (len(rows) - ns >= least)
            gain = np.where(ok, gs**2 / (hs + 1) + (g - gs) ** 2 / (h - hs + 1) - g**2 / (h + 1), -1.0)
            if len(gain) and gain.max() > best[0]:
                best = (gain.max(), (j, int(gain.argmax())))
    if best[1] is None:
        pred[rows] += step * g / (h + 1)
        return
    j, cut = best[1]
    low = bins[rows, j] <= cut
    for above, part in ((False, rows[low]), (True, rows[~low])):
        path = (*terms, (names[j], above, float(edges[j][cut])))
        out.append(path)
        _grow(bins, edges, names, grad, hess, depth - 1, least, path, part, out, step, pred)


def tree_paths(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = 30, depth: int = 3, least: int = 20):
    """Conjunctive rules from the paths of boosted trees (logistic loss, quantile bins)."""
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, 33)[1:-1])) for j in range(x.shape[1])]
    bins = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], 1)
    rate = np.clip(y.mean(), 1e-3, 1 - 1e-3)
    pred = np.full(len(y), np.log(rate / (1 - rate)))
    paths: list[tuple] = []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-pred))
        _grow(bins, edges, names, y - p, p * (1 - p), depth, least, (), np.arange(len(y)), paths, 0.3, pred)
    return list(dict.fromkeys(_tidy(p) for p in paths))


def _tidy(path):
    """One bound per statistic and direction, in a fixed order."""
    kept: dict[tuple[str, bool], float] = {}
    for name, above, t in path:
        old = kept.get((name, above))
        kept[name, above] = t if old is None else (max(old, t) if above else min(old, t))
    return tuple((n, a, t) for (n, a), t in sorted(kept.items()))


def lasso_logistic(z: np.ndarray, y: np.ndarray, penalty: float, rounds: int = 300) -> tuple[float, np.ndarray]:
    """Intercept and weights by accelerated proximal gradient; columns scaled to unit spread."""
    mean, spread = z.mean(0), np.maximum(z.std(0), 1e-9)
    s = (z - mean) / spread
    n, m = s.shape
    v = np.random.default_rng(0).normal(size=m)
    for _ in range(20):
        v = s.T @ (s @ v)
        v /= np.linalg.norm(v) or 1
    rate = 1 / (0.25 * (np.linalg.norm(s @ v) ** 2 / n + 1) + 1e-9)
    w = last = np.zeros(m)
    b = last_b = np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6))
    t = 1.0
    for _ in range(rounds):
        t_next = (1 + np.sqrt(1 + 4 * t * t)) / 2
        move = (t - 1) / t_next
        u, c = w + move * (w - last), b + move * (b - last_b)
        err = 1 / (1 + np.exp(-(s @ u + c))) - y
        last, last_b, t = w, b, t_next
        w = u - rate * (s.T @ err) / n
        w = np.sign(w) * np.maximum(np.abs(w) - rate * penalty, 0)
        b = c - rate * err.mean()
    w = w / spread
    return float(b - w @ mean), w


def fit_rules(x: np.ndarray, y: np.ndarray, names: list[str], most: int = 40) -> RuleModel:
    """Grow, extract, select: at most ``most`` rules survive the lasso path."""
    x = np.nan_to_num(x.astype(float))
    y = y.astype(float)
    base = (y.sum() + 1) / (len(y) + 2)
    if len(y) < 50 or y.min() == y.max():
        return RuleModel(float(np.log(base / (1 - base))))
    paths = tree_paths(x, y, names)
    z = np.stack([_holds(p, x, names) for p in paths], 1).astype(float) if paths else np.zeros((len(y), 0))
    z, first = np.unique(z, axis=1, return_index=True) if paths else (z, [])
    paths = [paths[i] for i in first]
    for penalty in (0.002, 0.004, 0.008, 0.016, 0.032, 0.064):
        b, w = lasso_logistic(z, y, penalty)
        if (np.abs(w) > 1e-6).sum() <= most:
            break
    keep = np.argsort(-np.abs(w))[:most]
    return RuleModel(b, [Rule(paths[i], float(w[i])) for i in sorted(keep) if abs(w[i]) > 1e-6])


def train(
    docs: DataFrame,
    labels: DataFrame,
    target: str = "quality",
    max_rows: int = MAX_TRAINING_ROWS,
    text: str = "text",
    id: str = "doc_id",
) -> RuleModel:
    """Fit on at most ``max_rows`` labelled rows outside the held-out fold."""
    wanted = (
        labels.where(~held_out(F.col(id)) & F.col(target).isNotNull())
        .select(F.col(id).cast("long").alias("id"), (F.col(target) > 0).cast("double").alias("y"))
        .orderBy(F.xxhash64("id"), "id", "y")
        .limit(max_rows)
    )
    rows = docs.select(F.col(id).cast("long").alias("id"), full_text(text).alias("text")).join(F.broadcast(wanted), "id")
    # ids may repeat in the documents: of each id and label one text stays, so the bound holds
    rows = rows.groupBy("id", "y").agg(F.min("text").alias("text"))
    stats = statistics(F.col("text"), F.col("words"))
    rows = rows.withColumn("words", words_of(F.col("text")))
    got = rows.select("id", "y", *[c.alias(n) for n, c in stats.items()]).toPandas()
    got = got.sort_values(list(got.columns))
    names = list(stats)
    return fit_rules(got[names].to_numpy(float).reshape(-1, len(names)), got["y"].to_numpy(float), names)


def score(docs: DataFrame, model: RuleModel, out: str = "score", text: str = "text") -> DataFrame:
    """``docs`` with the column ``out``; every other column stays as it is.

    Words and statistics are columns of their own below the rules; the optimizer does not
    merge projections that would repeat a costly expression for each use."""
    words, stat = "__words_of_text", "__statistic_{}"
    staged = docs.withColumn(words, words_of(full_text(text)))
    stats = statistics(full_text(text), F.col(words))
    staged = staged.withColumns({stat.format(n): c for n, c in stats.items()})
    fields = {n: F.col(stat.format(n)) for n in stats}
    return staged.withColumn(out, model.column(fields)).drop(words, *[stat.format(n) for n in stats])
