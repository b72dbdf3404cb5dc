"""Benchmark decontamination by a prefix-filtered set join.

The benchmark is the small side. Each of its windows must be contained whole in a run of
document words as long as the window, so with the words of a window ordered by rarity a
match needs the rarest word: the necessary prefix has length one. Document words that are
no window's rarest word are never looked at again. A hit on a rarest word fixes where the
window would lie (positional bound), whether it fits into the document at all (length
bound), and the words there are then compared one by one (exact verification).

Rarity is counted over all documents. The benchmark's windows are cut, made distinct and
dealt by hash into blocks of a checked number as a DataFrame; the driver holds the index of
one block at a time, which is broadcast, with one pass over the documents per block. So a
benchmark of any size works with bounded memory; results of the blocks are unioned before
the digest.

Null texts have no words. Items without words have no window and are never found; items
shorter than a window are one window. Repeated items count under their own item_id each; a
null item_id is an item as well, without a name to list. Repeated documents get a row each. Extra columns are ignored. Empty tables give
empty (documents) or all-clean (benchmark) results.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, UPPER, ascii_lower, ship, written

#: Fixed value: what a word is, after A-Z are lower-cased.
WORD = "[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
WINDOW = 10
#: Windows whose index is broadcast at once (about 150 bytes each in a worker).
BLOCK_WINDOWS = 200_000

_WORD = re.compile(WORD)
_FOLD = str.maketrans(UPPER, LOWER)


def words_of(text: str | None) -> list[str]:
    return _WORD.findall(text.translate(_FOLD)) if text else []


def item_windows(benchmark: DataFrame, size: int, text: str, id: str) -> DataFrame:
    """(words, items): the distinct windows and the items that hold each."""
    words = F.regexp_extract_all(ascii_lower(F.coalesce(F.col(text), F.lit(""))), F.lit(WORD), F.lit(0))
    items = benchmark.select(F.col(id).cast("long").alias("item"), words.alias("w")).where(F.size("w") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.size("w") - size + 1, F.lit(1)))
    each = items.select("item", F.explode(F.transform(starts, lambda i: F.slice("w", i, size))).alias("words"))
    held = F.transform(F.collect_set(F.struct("item")), lambda x: x["item"])  # a bare null would be left out
    return each.groupBy("words").agg(held.alias("items"))


def word_counts(docs: DataFrame, vocabulary: set[str], text: str = "text") -> Counter:
    """How often each word of a bounded vocabulary occurs in all documents."""
    known = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        keep = known.value
        for batch in batches:
            for t in batch.column(0).to_pylist():
                seen.update(w for w in words_of(t) if w in keep)
        yield pa.RecordBatch.from_pydict({"w": pa.array(list(seen), pa.string()), "n": pa.array(seen.values(), pa.int64())})

    counted = docs.select(F.col(text).alias("t")).mapInArrow(work, "w string, n long").groupBy("w").agg(F.sum("n").alias("n"))
    return Counter({x.w: x.n for x in counted.toLocalIterator()})


def prefix_index(windows: dict, counts: Counter) -> dict[str, list[tuple[int, tuple, list[int]]]]:
    """Rarest word -> (its place in the window, the window, its items)."""
    index: dict[str, list] = defaultdict(list)
    for w, items in windows.items():
        at = min(range(len(w)), key=lambda i: (counts[w[i]], w[i], i))
        index[w[at]].append((at, w, items))
    return dict(index)


def find_windows(words: list[str], index: dict) -> tuple[list[tuple[int, int]], set[int]]:
    """Spans (start, end) of window occurrences among the words, and their items."""
    spans, items = [], set()
    if not index.keys().isdisjoint(words):
        n = len(words)
        for p, word in enumerate(words):
            for at, w, owners in index.get(word, ()):
                a = p - at
                if a >= 0 and a + len(w) <= n and tuple(words[a : a + len(w)]) == w:
                    spans.append((a, a + len(w)))
                    items.update(owners)
    return spans, items


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _ordered(items: set) -> list:
    return sorted(items, key=lambda x: (x is None, x or 0))


def _block(docs: DataFrame, index: dict, text: str, id: str) -> DataFrame:
    held = docs.sparkSession.sparkContext.broadcast(index)
    longs = pa.list_(pa.int64())

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = held.value
        for batch in batches:
            out: dict[str, list] = {"n_words": [], "starts": [], "ends": [], "items": []}
            for t in batch.column(1).to_pylist():
                words = words_of(t)
                spans, items = find_windows(words, known)
                spans = merged(spans)
                out["n_words"].append(len(words))
                out["starts"].append([a for a, _ in spans])
                out["ends"].append([b for _, b in spans])
                out["items"].append(_ordered(items))
            kinds = (pa.int64(), longs, longs, longs)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(v, k) for v, k in zip(out.values(), kinds)), batch.column(2)],
                names=["id", *out, "mark"],
            )

    rows = docs.select(F.col(id).cast("long").alias("id"), F.col(text).alias("text"), F.xxhash64(text).alias("mark"))
    return rows.mapInArrow(
        work, "id long, n_words long, starts array<long>, ends array<long>, items array<long>, mark long"
    )


def contamination(
    docs: DataFrame,
    benchmark: DataFrame,
    size: int = WINDOW,
    text: str = "text",
    id: str = "doc_id",
    item_text: str = "text",
    item_id: str = "item_id",
    block_windows: int = BLOCK_WINDOWS,
    marked: bool = False,
) -> DataFrame:
    """(id, n_words, starts, ends, items): merged word spans of ``docs`` that benchmark
    windows cover, and the ids of the items whose windows occur.

    With more than ``block_windows`` windows the documents are read once per block and
    the blocks' findings meet by document; equal rows then come back as often as given.
    With ``marked`` the text's xxhash64 comes along as ``mark``.
    """
    ship(docs.sparkSession)
    windows = written(item_windows(benchmark, size, item_text, item_id), "windows")
    blocks = max(1, -(-windows.count() // block_windows))
    out = None
    for n in range(blocks):
        mine = windows.where(F.pmod(F.xxhash64("words"), F.lit(blocks)) == n).toLocalIterator()
        windows_of = {tuple(r["words"]): list(r["items"]) for r in mine}
        counts = word_counts(docs, {x for w in windows_of for x in w}, text) if windows_of else Counter()
        part = _block(docs, prefix_index(windows_of, counts), text, id)
        out = part if out is None else out.unionByName(part)
    if blocks == 1:
        return out if marked else out.drop("mark")
    passes = blocks
    wide = pa.list_(pa.int64())

    def join(found: pa.Table) -> pa.Table:
        copies = found.num_rows // passes
        lists = zip(found["starts"].to_pylist(), found["ends"].to_pylist())
        spans = merged([x for s, e in lists for x in zip(s, e)])
        owners = _ordered({x for r in found["items"].to_pylist() for x in r})
        return pa.table(
            {
                "id": found["id"].slice(0, copies),
                "n_words": found["n_words"].slice(0, copies),
                "starts": pa.array([[a for a, _ in spans]] * copies, wide),
                "ends": pa.array([[b for _, b in spans]] * copies, wide),
                "items": pa.array([owners] * copies, wide),
                "mark": found["mark"].slice(0, copies),
            }
        )

    out = out.groupBy("id", "mark").applyInArrow(
        join, "id long, n_words long, starts array<long>, ends array<long>, items array<long>, mark long"
    )
    return out if marked else out.drop("mark")


def digest(found: DataFrame) -> DataFrame:
    """The per-document digest: counts, the items' hash and whether anything was hit."""
    items = F.array_join(F.array_sort(F.transform("items", lambda x: x.cast("string"))), ",")
    hit = F.aggregate(F.zip_with("starts", "ends", lambda a, b: b - a), F.lit(0).cast("long"), lambda s, x: s + x)
    return found.select(
        F.col("id").alias("doc_id"),
        "n_words",
        hit.alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(items.cast("binary"), 256).alias("items_sha256"),
        (hit > 0).alias("contaminated"),
    )
