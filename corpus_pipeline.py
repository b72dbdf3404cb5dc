"""The corpus pipeline: five stages over ``documents``, each on what the one before kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes each
result as Parquet and reads it again as the next one's docs. All but the last return the
columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from coverage_rewriter.llm import conflict_packing, decontam, line_dedup, quality, simhash
from coverage_rewriter.llm.common import table, written

#: A document stays if its score for good quality reaches this.
KEEP_SCORE = 0.3
#: A repeated line of so many words goes even where its neighbours do not repeat.
LONG_LINE = 50


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rule ensemble does not reject."""
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    return quality.score(docs, model, "__score").where(F.col("__score") >= KEEP_SCORE).drop("__score")


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts less the later copies of repeated line runs and long lines; documents left without any line
    that was theirs alone go. n_chars follows the text."""
    done = line_dedup.dedup(docs, min_words=LONG_LINE)
    left = done.where((F.col("__n_removed") == 0) | (F.col("__n_removed") < F.col("__n_lines")))
    return left.withColumn("n_chars", F.when(F.col("__n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(
        *docs.columns
    )


def _of_row(docs: DataFrame, rows: DataFrame) -> Column:
    """Whether a row of ``docs`` is one of ``rows`` (__id, __mark): equal id, null or not,
    and equal text."""
    same_text = F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == rows["__mark"]
    return docs["doc_id"].cast("long").eqNullSafe(rows["__id"]) & same_text


def keep_one_of_similar(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of similar ones: that with the least id, null first."""
    found = simhash.similar_documents(docs).where("first")
    first = found.select(F.col("id").alias("__id"), F.col("mark").alias("__mark")).distinct()
    kept = docs.join(first, _of_row(docs, first), "left_semi")
    once = kept.withColumn("__mark", F.xxhash64(F.coalesce("text", F.lit("")))).dropDuplicates(["doc_id", "__mark"])
    return once.drop("__mark")


def drop_benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no benchmark window occurs."""
    texts = docs.withColumn("text", F.coalesce("text", F.lit("")))
    found = decontam.contamination(texts, table(spark, sf_dir, "benchmark"), marked=True)
    hit = found.where(F.size("items") > 0).select(F.col("id").alias("__id"), F.col("mark").alias("__mark")).distinct()
    return docs.join(hit, _of_row(docs, hit), "left_anti")


def pack_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, length, shard, bin, slot, oversize): where each document is packed."""
    return conflict_packing.pack(conflict_packing.items_of(docs)).withColumnRenamed("id", "doc_id")


STAGES = [
    ("quality", keep_quality),
    ("line dedup", drop_repeated_lines),
    ("near-dedup", keep_one_of_similar),
    ("decontamination", drop_benchmark_passages),
    ("packing", pack_documents),
]

#: No SQL: a fitted classifier and greedy packing are not expressible.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
