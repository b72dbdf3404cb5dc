"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Every distinct fingerprint emits all variants within half the radius; two fingerprints
within the radius share at least one variant (the midpoint of a shortest path), and all
fingerprints that share a variant are within the radius of each other. A bucket thus
holds no more fingerprints than a ball has points (65 for radius 2 on 64 bits), however
many documents stand behind them, and linking each to the bucket's least one loses no
connection. Documents with equal fingerprints are collapsed before anything is emitted,
so groups of copies of any size cost one row per partition.

Nulls read as the empty text; texts without words have fingerprint 0 and link like any
other; rows that repeat a doc_id each get a row of output; extra columns pass through
``near_duplicates`` untouched and are never looked at; empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import connected_components, discard, full_text, ship, written

BITS = 64
_BLOCK = 1 << 14


def shingle_hashes(text: str, width: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of ``width`` words of the lower-cased text."""
    # bytes.split() and bytes.lower() know ASCII only: white space is 0x20 and 0x09-0x0D
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, np.uint64)
    line = b" ".join(words)
    if len(words) <= width:
        return np.array([xxhash.xxh64_intdigest(line, 42)], np.uint64)
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = np.concatenate(([0], ends[:-1]))[: len(words) - width + 1].tolist()
    stops = (ends[width - 1 :] - 1).tolist()
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(line[a:b], 42) for a, b in zip(starts, stops)), np.uint64, len(starts))


def majority(hashes: np.ndarray) -> int:
    """Bit i is 1 if it is set in over half of the hashes."""
    if not len(hashes):
        return 0
    votes = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), _BLOCK):
        part = hashes[at : at + _BLOCK].astype(">u8")
        votes += np.unpackbits(part.view(np.uint8)).reshape(-1, BITS).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * votes > len(hashes)).tobytes(), "big")


def fingerprints(docs: DataFrame, width: int = 3, text: str = "text", id: str = "doc_id") -> DataFrame:
    """(id, fp) per row; fp is the 64-bit fingerprint as a signed long."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [majority(shingle_hashes(t or "", width)) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(np.array(found, np.uint64).view(np.int64))], names=["id", "fp"]
            )

    ship(docs.sparkSession)
    rows = docs.select(F.col(id).cast("long").alias("id"), full_text(text).alias("text"))
    return rows.mapInArrow(work, "id long, fp long")


def _signed(value: int) -> int:
    return value - (1 << BITS) if value >> (BITS - 1) else value


def ball_masks(reach: int) -> list[int]:
    """All masks of at most ``reach`` set bits, as signed longs."""
    return [
        _signed(sum(1 << b for b in bits)) for k in range(reach + 1) for bits in combinations(range(BITS), k)
    ]


def fingerprint_links(distinct: DataFrame, radius: int = 2) -> DataFrame:
    """Distinct fingerprints (fp) -> edges (u, v) that connect all within ``radius``.

    ``radius`` is even: then all of a bucket are within it of each other, and a star per
    bucket has the same components as all pairs. The distance is verified all the same.
    """
    if radius % 2 or not 0 <= radius <= 4:
        raise ValueError("radius must be 0, 2 or 4")
    variants = distinct.select(
        "fp", F.explode(F.array(*[F.col("fp").bitwiseXOR(F.lit(m)) for m in ball_masks(radius // 2)])).alias("variant")
    )
    starred = variants.withColumn("least", F.expr("min(fp) over (partition by variant)"))
    return (
        starred.where((F.col("fp") != F.col("least")) & (F.bit_count(F.col("fp").bitwiseXOR(F.col("least"))) <= radius))
        .select(F.col("fp").alias("u"), F.col("least").alias("v"))
        .distinct()
    )


def near_duplicates(
    docs: DataFrame, width: int = 3, radius: int = 2, text: str = "text", id: str = "doc_id"
) -> DataFrame:
    """(id, fp, component_id) per row of ``docs``; component_id is the least id that is
    reachable over links between fingerprints at ``radius`` or fewer differing bits."""
    prints = written(fingerprints(docs, width, text, id), "fingerprints")
    distinct = prints.groupBy("fp").agg(F.min("id").alias("first_id"))
    roots = connected_components(fingerprint_links(prints.select("fp").distinct(), radius))
    linked = roots.join(distinct, F.col("node") == F.col("fp")).select("fp", "root", "first_id")
    of_root = linked.groupBy("root").agg(F.min("first_id").alias("component_id"))
    by_print = linked.join(of_root, "root").select("fp", "component_id")
    heads = distinct.join(by_print, "fp", "left").select(
        "fp", F.coalesce("component_id", "first_id").alias("component_id")
    )
    # written, so that the join deals out both sides itself and may split a hot fingerprint
    return prints.join(written(heads, "heads"), "fp").select("id", "fp", "component_id")


def fingerprint_hex(fp: Column) -> Column:
    """16 lowercase hex digits."""
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


#: Documents as near-duplicates: words per shingle and least Jaccard similarity; words per
#: shingle of the fingerprints, as in ``near_duplicates``.
WORDS, SIMILARITY, PRINT_WORDS = 5, 0.8, 3
#: Texts (about) whose shingles are counted to put common ones last, and how many of those
#: are told apart. They steer the work only: any order finds the same pairs.
ORDER_SAMPLE, ORDER_SHINGLES = 10_000, 100_000
_SLACK = 1e-9  # against rounding of bounds, on the safe side


def shingle_set(text: str, width: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles."""
    return np.unique(shingle_hashes(text, width))


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    if not len(a) and not len(b):
        return 1.0
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def _common_shingles(rows: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that a sample of the texts repeats, sorted, and their counts there."""
    share = min(1.0, ORDER_SAMPLE / max(rows.count(), 1))
    some = rows.where(F.pmod(F.col("mark"), F.lit(1 << 20)) < int(np.ceil(share * (1 << 20))))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_set(t) for t in set(batch.column(0).to_pylist())]
            token, n = np.unique(np.concatenate([np.empty(0, np.uint64), *sets]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(token.view(np.int64)), pa.array(n.astype(np.int64))], names=["token", "n"])

    counts = some.select("text").mapInArrow(work, "token long, n long").groupBy("token").agg(F.sum("n").alias("n"))
    top = counts.where("n > 1").orderBy(F.desc("n"), "token").limit(ORDER_SHINGLES).toArrow()
    token, n = top["token"].to_numpy().view(np.uint64), top["n"].to_numpy()
    order = np.argsort(token)
    return token[order], n[order]


def prefix_shingles(found: np.ndarray, similarity: float, common: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The first shingles of a set, rare ones before common ones, ties by value: so many
    that any set similar to it shares one of them and has that one among its own first.
    The rare and the common ones apart."""
    if not len(found):
        return found, found
    keep = len(found) - int(np.ceil(similarity * len(found) - _SLACK)) + 1
    token, n = common
    if not len(token):
        return found[:keep], found[:0]
    at = np.minimum(np.searchsorted(token, found), len(token) - 1)
    seen = np.where(token[at] == found, n[at], 0)
    order = np.argsort(seen, kind="stable")[:keep]
    rare = min(int((seen == 0).sum()), keep)
    return found[order[:rare]], found[order[rare:]]


#: Bits of the parity sketch that every set has (its first words are compared in the JVM).
SKETCH_BITS = 512
_WORDS = [f"p{i}" for i in range(SKETCH_BITS // 64)]


def parity_sketch(found: np.ndarray) -> np.ndarray:
    """Which residues of the hashes occur an odd number of times, as 64-bit words. There are
    at least as many bits as shingles, a power of two.

    Sketches of two sets differ in no more bits than the sets in elements, so a pair that
    differs in too many is not similar, whatever the hashes do."""
    bits = max(SKETCH_BITS, 1 << max(len(found) - 1, 0).bit_length())
    odd = np.bincount((found & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<u8")


def folded(sketch: np.ndarray, words: int) -> np.ndarray:
    """The sketch with fewer bits: equal to one made with as many."""
    return np.bitwise_xor.reduce(sketch.reshape(-1, words), axis=0)


def may_be_similar(a: np.ndarray, b: np.ndarray, sizes: int, similarity: float) -> bool:
    """False only if the sets of these sketches, ``sizes`` shingles together, are not similar."""
    words = min(len(a), len(b))
    apart = np.bitwise_count(folded(a, words) ^ folded(b, words)).sum()
    return apart <= _most_apart(sizes, similarity)


def _most_apart(sizes, similarity: float):
    """Elements in which two similar sets may differ."""
    return sizes * ((1 - similarity) / (1 + similarity)) + _SLACK


def _sketched(pairs: DataFrame, made: DataFrame, similarity: float) -> DataFrame:
    """The pairs (u, v) that the whole sketches let through."""
    pairs = written(pairs, "candidates")
    keys = pairs.select(F.explode(F.array("u", "v")).alias("key")).distinct()
    known = written(made.select("key", "size", "sketch").join(keys, "key", "left_semi").dropDuplicates(["key"]), "sketches")
    both = pairs.join(known.toDF("u", "nu", "a"), "u").join(known.toDF("v", "nv", "b"), "v")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            read = lambda c: [np.frombuffer(x, "<u8") for x in c.to_pylist()]
            sizes = batch.column(4).to_pylist()
            good = [may_be_similar(a, b, n, similarity) for a, b, n in zip(read(batch.column(2)), read(batch.column(3)), sizes)]
            yield batch.select([0, 1]).filter(pa.array(good, pa.bool_()))

    out = written(both.select("u", "v", "a", "b", (F.col("nu") + F.col("nv")).alias("n")).mapInArrow(work, "u long, v long"), "pairs")
    discard(pairs)
    discard(known)
    return out


def _verified(pairs: DataFrame, made: DataFrame, rows: DataFrame, similarity: float) -> DataFrame:
    """Of pairs (u, v) of shingle sets those that are similar, compared whole. The sets are
    made again from the texts, one text for each set that is in a pair."""
    keys = written(pairs.select(F.explode(F.array("u", "v")).alias("key")).distinct(), "keys")
    owners = written(made.select("key", "mark").join(keys, "key", "left_semi").groupBy("key").agg(F.min("mark").alias("mark")), "owners")

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = {set_key(x): x.tobytes() for x in map(shingle_set, set(batch.column(0).to_pylist()))}
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(found), pa.int64()), pa.array(list(found.values()), pa.binary())], names=["key", "shingles"]
            )

    near = rows.select("text", "mark").join(owners.select("mark"), "mark", "left_semi")
    blobs = written(near.select("text").mapInArrow(sets, "key long, shingles binary").dropDuplicates(["key"]), "shingles")
    both = pairs.join(blobs.toDF("u", "a"), "u").join(blobs.toDF("v", "b"), "v")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            read = lambda c: [np.frombuffer(x, np.uint64) for x in c.to_pylist()]
            good = [jaccard(a, b) >= similarity for a, b in zip(read(batch.column(2)), read(batch.column(3)))]
            yield batch.select([0, 1]).filter(pa.array(good, pa.bool_()))

    out = written(both.select("u", "v", "a", "b").mapInArrow(verify, "u long, v long"), "links")
    for df in (keys, owners, blobs):
        discard(df)
    return out


def set_key(found: np.ndarray) -> int:
    """A shingle set's hash as a signed long; texts with equal sets are one node."""
    return _signed(xxhash.xxh64_intdigest(found.tobytes(), 42))


def _shared_shingles(made: DataFrame) -> DataFrame:
    """(token, key, size, place): the prefix shingles of distinct sets that others share.

    One shuffle: sets with a shingle that the sample did not repeat meet at it and are
    counted there; the sample's common ones, which alone may stand in a great share of all
    sets, skip that."""
    sets = made.select("key", "size", "tokens", "often").dropDuplicates(["key"])
    seen = Window.partitionBy("token")
    # size and place in one long keep the shuffled rows short
    at = lambda n, p: F.shiftleft(n.cast("long"), 32).bitwiseOR(p.cast("long"))
    rare = sets.select("key", "size", F.posexplode("tokens").alias("place", "token"))
    rare = rare.select("token", "key", at(F.col("size"), F.col("place")).alias("at")).withColumn("n", F.count(F.lit(1)).over(seen)).where("n > 1")
    often = sets.select("key", "size", F.size("tokens").alias("before"), F.posexplode("often").alias("place", "token"))
    often = often.select("token", "key", at(F.col("size"), F.col("before") + F.col("place")).alias("at"))
    posts = rare.drop("n").unionByName(often)
    size, place = F.shiftright("at", 32).cast("int"), F.col("at").bitwiseAND(F.lit((1 << 32) - 1)).cast("int")
    return written(posts.select("token", "key", size.alias("size"), place.alias("place")), "shared")


def _fits(nu: Column, iu: Column, nv: Column, iv: Column, similarity: float) -> Column:
    """Length and position bounds: of two similar sets no one is much larger, and after the
    first shingle that they share both have enough left."""
    longest = F.least(nu, nv) >= similarity * F.greatest(nu, nv) - _SLACK
    return longest & (F.least(nu - iu, nv - iv) >= similarity / (1 + similarity) * (nu + nv) - _SLACK)


def _fingerprint_pairs(made: DataFrame) -> DataFrame:
    """Pairs (u, v) of distinct shingle sets that ball hashing brings together: each set of a
    fingerprint meets the least set of it, and so do the least sets of linked fingerprints."""
    prints = written(made.groupBy("fp").agg(F.min("key").alias("head")), "prints")
    links = fingerprint_links(prints.select("fp"))
    end = lambda name, head: prints.select(F.col("fp").alias(name), F.col("head").alias(head))
    near = links.join(end("u", "a"), "u").join(end("v", "b"), "v").select("a", "b")
    same = made.select("fp", F.col("key").alias("a")).distinct().join(prints.withColumnRenamed("head", "b"), "fp").select("a", "b")
    met = same.unionByName(near).where("a <> b")
    out = written(met.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "near-prints")
    discard(prints)
    return out


def _unconnected(pairs: DataFrame, parts: DataFrame) -> DataFrame:
    """The pairs (u, v) whose ends are not in one component (node, root)."""
    end = lambda name: parts.select(F.col("node").alias(name), F.col("root").alias(f"root_{name}"))
    both = pairs.join(end("u"), "u", "left").join(end("v"), "v", "left")
    return both.where(F.coalesce(F.col("root_u") != F.col("root_v"), F.lit(True))).select("u", "v")


def _set_components(made: DataFrame, rows: DataFrame, similarity: float) -> DataFrame:
    """(node, root) of the shingle sets that have a similar one.

    What ball hashing of the fingerprints brings together comes first; the prefix shingles
    then meet what is similar but further apart than the radius, or did not meet there."""
    met = _fingerprint_pairs(made)
    balls = _sketched(met, made, similarity)
    discard(met)
    alike = _verified(balls, made, rows, similarity)
    hashed = written(connected_components(alike), "parts")
    shared = _shared_shingles(made)
    # round one, two stars per shingle: around the set in which it stands first, which nearly
    # all of a group of near copies are similar to, and around the least set
    member = lambda *names: F.min(F.struct(*names))
    heads = shared.groupBy("token").agg(member("place", "key", "size").alias("front"), member("key", "place", "size").alias("least"))
    heads = written(heads, "stars")  # so that the join deals out both sides itself and may split a hot shingle
    met = shared.join(heads, "token")
    each = F.explode(F.array(*[F.struct(F.col(f"{h}.key").alias("v"), F.col(f"{h}.size").alias("nv"), F.col(f"{h}.place").alias("iv")) for h in ("front", "least")]))
    met = met.select(F.col("key").alias("u"), F.col("size").alias("nu"), F.col("place").alias("iu"), each.alias("h")).select("u", "nu", "iu", "h.*")
    met = met.where((F.col("u") != F.col("v")) & _fits(F.col("nu"), F.col("iu"), F.col("nv"), F.col("iv"), similarity))
    met = met.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    star = _sketched(_unconnected(met, hashed), made, similarity)
    discard(heads)
    linked = written(connected_components(alike.unionByName(_verified(star, made, rows, similarity))), "parts")
    # round two, every pair that shares a shingle and is not connected yet: only sets of
    # different components meet, so a component's size is never squared
    placed = shared.join(linked.withColumnRenamed("node", "key"), "key", "left").withColumn("part", F.coalesce("root", "key")).drop("root")
    mixed = placed.groupBy("token").agg(F.min("part").alias("a"), F.max("part").alias("b")).where("a < b").select("token")
    placed = written(placed.join(written(mixed, "mixed"), "token", "left_semi"), "placed")
    discard(shared)
    sketches = made.select("key", *_WORDS).join(placed.select("key").distinct(), "key", "left_semi").dropDuplicates(["key"])
    placed = written(placed.join(sketches, "key"), "placed")
    name = lambda end: placed.select("token", *[F.col(c).alias(c + end) for c in ("key", "part", "size", "place", *_WORDS)])
    apart = reduce(lambda x, y: x + y, [F.bit_count(F.col(f"{w}_u").bitwiseXOR(F.col(f"{w}_v"))) for w in _WORDS])
    near = (
        (F.col("key_u") > F.col("key_v"))
        & (F.col("part_u") != F.col("part_v"))
        & _fits(F.col("size_u"), F.col("place_u"), F.col("size_v"), F.col("place_v"), similarity)
        & (apart <= _most_apart(F.col("size_u") + F.col("size_v"), similarity))
    )
    left = name("_u")
    pairs = left.join(name("_v").withColumnRenamed("token", "same"), (F.col("token") == F.col("same")) & near)
    pairs = pairs.select(F.col("key_u").alias("u"), F.col("key_v").alias("v")).distinct().join(star.unionByName(balls), ["u", "v"], "left_anti")
    more = _verified(_sketched(pairs, made, similarity), made, rows, similarity)
    discard(placed)
    return connected_components(linked.select(F.col("node").alias("u"), F.col("root").alias("v")).unionByName(more))


def similar_documents(docs: DataFrame, similarity: float = SIMILARITY, text: str = "text", id: str = "doc_id") -> DataFrame:
    """(id, mark, group, first): documents linked by a Jaccard similarity of ``similarity``
    or more on 5-word shingles; group is the least id of the component, null before all.
    Texts without words are alike. ``mark`` is the text's hash, so that rows which share an
    id, or have none, stand apart; ``first`` tells the component's least (id, mark).

    The groups are exact at any size of the table. Texts with equal shingle sets are one
    node. Those that op1's ball hashing of 64-bit fingerprints brings together are compared
    first, and linked if they are similar. Two similar sets share a shingle of their prefixes (a fifth of a set, the rarest
    first), so a join on prefix shingles meets every similar pair; all that it meets, that
    length, position and parity sketch let through and that is not connected by then is
    compared whole.
    """
    ship(docs.sparkSession)
    rows = docs.select(
        F.col(id).cast("long").alias("id"), full_text(text).alias("text"), F.xxhash64(full_text(text)).alias("mark")
    )
    held = docs.sparkSession.sparkContext.broadcast(_common_shingles(rows))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        longs = pa.list_(pa.int64())
        for batch in batches:
            sets = [shingle_set(t) for t in batch.column(1).to_pylist()]
            parts = [prefix_shingles(x, similarity, held.value) for x in sets]
            sketches = [parity_sketch(x) for x in sets]
            prints = [majority(shingle_hashes(t, PRINT_WORDS)) for t in batch.column(1).to_pylist()]
            first = np.array([folded(x, len(_WORDS)) for x in sketches], np.uint64).view(np.int64).reshape(-1, len(_WORDS))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    batch.column(2),
                    pa.array([set_key(x) for x in sets], pa.int64()),
                    pa.array([len(x) for x in sets], pa.int32()),
                    pa.array([a.view(np.int64) for a, _ in parts], longs),
                    pa.array([b.view(np.int64) for _, b in parts], longs),
                    pa.array([x.tobytes() for x in sketches], pa.binary()),
                    pa.array(np.array(prints, np.uint64).view(np.int64)),
                    *(pa.array(np.ascontiguousarray(c)) for c in first.T),
                ],
                names=["id", "mark", "key", "size", "tokens", "often", "sketch", "fp", *_WORDS],
            )

    columns = "id long, mark long, key long, size int, tokens array<long>, often array<long>, sketch binary, fp long, "
    made = written(rows.mapInArrow(work, columns + ", ".join(f"{w} long" for w in _WORDS)), "prefixes")
    roots = _set_components(made, rows, similarity)
    placed = made.select("id", "mark", "key").join(roots.withColumnRenamed("node", "key"), "key", "left")
    placed = written(placed.select("id", "mark", F.coalesce("root", "key").alias("root")), "placed")
    discard(made)
    order = F.struct(F.col("id").isNotNull().alias("known"), "id", "mark")
    # written, so that the join deals out both sides itself and may split a large component
    heads = written(placed.groupBy("root").agg(F.min(order).alias("head")), "heads")
    return placed.join(heads, "root").select("id", "mark", F.col("head.id").alias("group"), (order == F.col("head")).alias("first"))
