"""The operators' registered queries: thin digests over the operators' own outputs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_dedup, conflict_packing, decontam, hamming_topk, line_dedup, quality, secrets, simhash, token_packing, toxicity
from .common import LOWER, UPPER, held_out, table, written


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select(
        F.col("id").alias("doc_id"), simhash.fingerprint_hex(F.col("fp")).alias("fingerprint"), "component_id"
    )


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))
    return scored.select(
        F.col("id").alias("doc_id"),
        held_out(F.col("id")).alias("held_out"),
        "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"),
        "neighbours",
        "opened",
    )


def op7_byte_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_dedup.digest(byte_dedup.remove_repeats(table(spark, sf_dir, "documents")))


OP7_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, encode(coalesce(text, '')) AS b FROM documents),
w AS (
  SELECT r, i, md5(b[i + 1 : i + {byte_dedup.LENGTH}]) AS s
  FROM (SELECT r, b, unnest(range(0, octet_length(b) - {byte_dedup.LENGTH - 1})) AS i FROM d)),
hit AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY s) AS c FROM w) WHERE c > 1),
fresh AS (
  SELECT r, i, CASE WHEN i <= lag(i) OVER (PARTITION BY r ORDER BY i) + {byte_dedup.LENGTH} THEN 0 ELSE 1 END AS f FROM hit),
island AS (SELECT r, i, sum(f) OVER (PARTITION BY r ORDER BY i) AS g FROM fresh),
span AS (SELECT r, g, min(i) AS lo, max(i) + {byte_dedup.LENGTH} AS hi FROM island GROUP BY r, g),
cut AS (
  SELECT r, lo, hi, coalesce(lag(hi) OVER (PARTITION BY r ORDER BY lo), 0) AS was,
         row_number() OVER (PARTITION BY r ORDER BY lo DESC) = 1 AS last FROM span),
piece AS (
  SELECT r, lo, hi, b[was + 1 : lo] AS p, CASE WHEN last THEN b[hi + 1 : octet_length(b)] ELSE ''::BLOB END AS q
  FROM cut JOIN d USING (r)),
kept AS (
  SELECT r, sum(hi - lo)::BIGINT AS m, count(*) AS n,
         list_reduce(list(p || q ORDER BY lo), lambda x, y: x || y) AS k FROM piece GROUP BY r)
SELECT doc_id, octet_length(b)::BIGINT AS n_bytes, coalesce(m, 0)::BIGINT AS n_removed, coalesce(n, 0)::BIGINT AS n_spans,
       sha256(CASE WHEN n IS NULL THEN b ELSE k END) AS kept_sha256
FROM d LEFT JOIN kept USING (r)
"""


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.digest(decontam.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


OP8_SQL = f"""
WITH dw AS (
  SELECT doc_id, row_number() OVER () AS r,
         regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{decontam.WORD}') AS w
  FROM documents),
bw AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{decontam.WORD}') AS w
  FROM benchmark),
win AS (
  SELECT DISTINCT item_id, k, array_to_string(w[i + 1 : i + k], ' ') AS s
  FROM (SELECT item_id, w, least({decontam.WINDOW}, len(w)) AS k,
               unnest(range(0, len(w) - least({decontam.WINDOW}, len(w)) + 1)) AS i
        FROM bw WHERE len(w) > 0)),
dwin AS (
  SELECT r, i, k, array_to_string(w[i + 1 : i + k], ' ') AS s
  FROM (SELECT r, w, k, unnest(range(0, len(w) - k + 1)) AS i
        FROM dw, (SELECT DISTINCT k FROM win) WHERE len(w) >= k)),
hit AS (SELECT r, item_id, i, dwin.k AS k FROM dwin JOIN win ON dwin.s = win.s AND dwin.k = win.k),
places AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + k)) AS p FROM hit) GROUP BY r),
found AS (
  SELECT r, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids
  FROM (SELECT DISTINCT r, item_id::VARCHAR AS s FROM hit) GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN places USING (r) LEFT JOIN found USING (r)
"""


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    scored = quality.score(docs.select("doc_id", "text"), model)
    return scored.select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted")
    )


def op3_token_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_packing.digest(token_packing.pack(table(spark, sf_dir, "documents")))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", F.xxhash64("text").alias("of"))
    levels = line_dedup.suffix_levels(written(line_dedup.line_ids(docs), "lines"))
    runs = line_dedup.maximal_runs(docs, levels=levels)
    runs = runs.groupBy("doc", "mark").agg(F.count(F.lit(1)).alias("n"), F.max(F.col("end") - F.col("start")).alias("longest"))
    done = line_dedup.dedup(docs, levels=levels).select(
        "doc_id",
        "of",
        F.col("__n_lines").alias("n_lines"),
        F.col("__n_removed").alias("n_removed"),
        F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"),
    )
    # texts are digested by now; what meets here is short
    done = done.join(runs, F.col("doc_id").cast("long").eqNullSafe(F.col("doc")) & (F.col("of") == F.col("mark")), "left")
    return done.select(
        "doc_id",
        "n_lines",
        "n_removed",
        "kept_sha256",
        F.coalesce("n", F.lit(0)).alias("n_runs"),
        F.coalesce("longest", F.lit(0)).cast("long").alias("longest_run"),
    )


OP5_SQL = f"""
WITH RECURSIVE docs AS (
  SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents WHERE text IS NOT NULL),
line AS (SELECT doc_id, unnest(range(1, len(ls) + 1)) AS i, unnest(ls) AS x FROM docs),
-- runs that occur twice, a line longer in each round, named by where they come first
longer AS (
  SELECT 1 AS n, doc_id, i, min({{'d': doc_id, 'i': i}}) OVER (PARTITION BY x) AS head FROM line
  QUALIFY count(*) OVER (PARTITION BY x) > 1
  UNION ALL
  SELECT n + 1, longer.doc_id, longer.i, min({{'d': longer.doc_id, 'i': longer.i}}) OVER (PARTITION BY head, x)
  FROM longer JOIN line ON line.doc_id = longer.doc_id AND line.i = longer.i + n
  QUALIFY count(*) OVER (PARTITION BY head, x) > 1),
longest AS (SELECT doc_id, i, max(n) AS n FROM longer GROUP BY doc_id, i HAVING max(n) >= {line_dedup.MIN_LINES}),
maximal AS (
  SELECT doc_id, n FROM (
    SELECT doc_id, i, n, max(i + n) OVER (PARTITION BY doc_id ORDER BY i RANGE BETWEEN 1 PRECEDING AND 1 PRECEDING) AS was FROM longest)
  WHERE was IS NULL OR was < i + n),
runs AS (SELECT doc_id, count(*) AS n_runs, max(n) AS longest_run FROM maximal GROUP BY doc_id),
least AS (SELECT doc_id, i, head = {{'d': doc_id, 'i': i}} AS first FROM longer WHERE n = {line_dedup.MIN_LINES}),
gone AS (
  SELECT doc_id, list(p) AS ps FROM (
    SELECT doc_id, p FROM (SELECT doc_id, first, unnest(range(i, i + {line_dedup.MIN_LINES})) AS p FROM least)
    GROUP BY doc_id, p HAVING NOT bool_or(first)) GROUP BY doc_id),
kept AS (
  SELECT doc_id, len(ls) AS n, coalesce(len(ps), 0) AS m,
         array_to_string([ls[p] FOR p IN range(1, len(ls) + 1) IF NOT list_contains(coalesce(ps, []), p)], chr(10)) AS t
  FROM docs LEFT JOIN gone USING (doc_id))
SELECT doc_id, coalesce(n, 0)::BIGINT AS n_lines, coalesce(m, 0)::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256,
       coalesce(n_runs, 0)::BIGINT AS n_runs, coalesce(longest_run, 0)::BIGINT AS longest_run
FROM documents LEFT JOIN kept USING (doc_id) LEFT JOIN runs USING (doc_id)
"""


def op6_conflict_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = conflict_packing.pack(conflict_packing.items_of(table(spark, sf_dir, "documents")))
    return packed.withColumnRenamed("id", "doc_id")


def op4_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.find_secrets(table(spark, sf_dir, "documents")))


def op10_hamming_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    codes = table(spark, sf_dir, "embeddings").select(
        F.col("vec_id").alias("id"), hamming_topk.sign_code(F.col("embedding")).alias("code")
    )
    found = hamming_topk.top_k(codes, codes.where(F.col("id") % 50 == 0), k=10)
    return found.select("query_id", "rank", F.col("id").alias("vec_id"), "distance")


OP10_SQL = """
WITH c AS (
  SELECT vec_id, list_sum(list_transform(range(0, 32), lambda i: CASE WHEN embedding[i + 1] > 0 THEN 1::BIGINT << i ELSE 0 END))::BIGINT AS lo,
         list_sum(list_transform(range(0, 32), lambda i: CASE WHEN embedding[i + 33] > 0 THEN 1::BIGINT << i ELSE 0 END))::BIGINT AS hi
  FROM embeddings WHERE len(embedding) > 0),
pairs AS (
  SELECT q.vec_id AS query_id, c.vec_id, (bit_count(xor(q.lo, c.lo)) + bit_count(xor(q.hi, c.hi)))::BIGINT AS distance
  FROM c AS q, c WHERE q.vec_id % 50 = 0),
ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY distance, vec_id)::INTEGER AS rank FROM pairs)
SELECT query_id, rank, vec_id, distance FROM ranked WHERE rank <= 10
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_simhash": op1_simhash,
        "op2_toxicity": op2_toxicity,
        "op3_token_packing": op3_token_packing,
        "op4_secrets": op4_secrets,
        "op5_line_dedup": op5_line_dedup,
        "op6_conflict_packing": op6_conflict_packing,
        "op7_byte_dedup": op7_byte_dedup,
        "op8_decontamination": op8_decontamination,
        "op9_quality": op9_quality,
        "op10_hamming_topk": op10_hamming_topk,
    }


def oracle_sql() -> dict[str, str]:
    return {"op5_line_dedup": OP5_SQL, "op7_byte_dedup": OP7_SQL, "op8_decontamination": OP8_SQL, "op10_hamming_topk": OP10_SQL}
