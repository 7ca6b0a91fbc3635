"""The corpus pipeline: toxicity, near duplicates, benchmark leaks, personal data, source mix.

Every stage is written as Parquet and reread as the next one's documents, in the folder that all executors share.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chronolink.llm import decontaminate, mixing, ngram_join, pii, toxicity
from chronolink.llm.scratch import Scratch

ORACLE_SQL = None  # learnt scores and iterations have no SQL; the tests compare with brute force


def _less(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """Documents whose doc_id is not among ``gone``; those without one stay."""
    return docs.join(gone.select("doc_id").where("doc_id is not null").distinct(), "doc_id", "left_anti").select([F.col(f"`{c}`") for c in docs.columns])


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves out what the factorisation machine rejects at 0.3.

    Null and empty texts score as the base rate and stay; rows that share a doc_id leave together if one of them is
    rejected; rows without a doc_id stay. Without labels of both kinds nothing is rejected. Columns stay as they are.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return _less(docs, toxicity.score(docs, toxicity.learn(docs, labels)).where("predicted = 1"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the smallest doc_id of each group linked at a Jaccard similarity of 0.75 on five-word shingles.

    Null and blank texts and rows without a doc_id link with nothing and stay; rows that share a doc_id are one document
    and stay or leave together. Columns stay as they are.
    """
    groups = ngram_join.jaccard_groups(docs)
    return _less(docs, groups.where("component_id <> doc_id"))


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves out documents that contain a benchmark item.

    Null and empty texts contain none; rows that share a doc_id leave together; rows without a doc_id stay. Without items
    nothing leaves. Columns stay as they are.
    """
    return _less(docs, decontaminate.leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")))


def redact_pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data by its kind in brackets; a column n_chars follows, if there is one.

    Every row stays, repeated ones too; null texts stay null. Other columns stay as they are.
    """
    out = pii.redact(docs, pii.learn(docs))
    if "n_chars" not in docs.columns:
        return out
    return out.withColumn("n_chars", F.coalesce(F.length("text").cast(docs.schema["n_chars"].dataType), F.col("n_chars")))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents of the mix with size, source_size, target, taken, copies and rate; what it takes no copy of is left out.

    Null, empty and blank texts have size 0 and are never taken. Rows that share a doc_id, or have none, are documents of their
    own and get the copies of as many rows of the mix, by source and size. A column of the documents that is called like
    one of the mix keeps its name, the mix's own then begins with mix_.
    """
    plan = mixing.mix(docs)
    named = {c: c if c not in docs.columns else f"mix_{c}" for c in plan.columns if c not in ("doc_id", "source")}
    key = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("null"))
    row = F.struct("source", "size", *[c for c in named if c != "size"])
    plans = plan.select(key("doc_id").alias("__key"), row.alias("__row")).groupBy("__key").agg(F.sort_array(F.collect_list("__row")).alias("__rows"))
    size = F.coalesce(F.regexp_count("text", F.lit(mixing.WORDS)), F.lit(0))
    order = F.when(F.size("__rows") > 1, F.struct("source", size.cast("long").alias("size"), F.xxhash64("text")))
    met = docs.withColumn("__key", key("doc_id")).join(plans, "__key")
    place = F.row_number().over(Window.partitionBy("__key").orderBy(order))
    met = met.withColumn("__own", F.element_at("__rows", place)).where("__own.copies > 0")
    return met.select(*[F.col(f"`{c}`") for c in docs.columns], *[F.col(f"__own.{c}").alias(n) for c, n in named.items()])


STAGES = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_leaks),
    ("pii", redact_pii),
    ("mixing", mix_sources),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole table of documents; an empty table gives an empty one."""
    docs, scratch = spark.read.parquet(f"{sf_dir}/documents.parquet"), Scratch(spark, "pipeline")
    for name, stage in STAGES:
        docs = scratch.save(stage(spark, docs, sf_dir), name)
    return docs
