"""Corpus pipeline: quality, exact copies, near copies, benchmark leaks, packing.

Each stage works on all rows its predecessor kept, decides with one operator, and returns whole rows of documents (the last
one: the packed pieces). Rows are told apart by id and text, so repeated ids do no harm; of rows equal in both, the dedup stages keep one,
that whose columns together have the least hash. Ids may be whole numbers of any width; other types are refused.

Nulls, empty and very long texts and ties: as each operator defines. Extra columns of any name pass through every stage but the last.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ptree_spark.llm.decontamination import contamination
from ptree_spark.llm.exact_dedup import group_copies
from ptree_spark.llm.importance import resample
from ptree_spark.llm.jaccard_join import near_classes
from ptree_spark.llm.packing import pack
from ptree_spark.llm.rows import row_key
from ptree_spark.shipping import materialise

def _stay(docs: DataFrame, chosen: DataFrame, once: bool = False) -> DataFrame:
    """The rows of docs whose id and key are in chosen (doc_id, rk); one of each if once."""
    row, ordered = [f"{n}_{uuid.uuid4().hex}" for n in ("row", "order")]
    whole = docs.select(F.struct("*").alias(row), F.col("doc_id").cast("long").alias("i"), row_key(F.col("doc_id"), F.col("text")).alias("k"))
    c = chosen.select(F.col("doc_id").alias("ci"), F.col("rk").alias("ck")).hint("shuffle_hash")
    kept = whole.join(c, F.col("i").eqNullSafe(F.col("ci")) & (F.col("k") == F.col("ck")), "left_semi")
    if once:
        plain = [F.col(f"{row}.`{f.name}`") for f in docs.schema if not _holds_map(f.dataType)]
        kept = kept.withColumn(ordered, F.xxhash64(*plain)).groupBy("i", "k").agg(F.min_by(row, ordered).alias(row))
    return kept.select(f"{row}.*")


def _holds_map(t: T.DataType) -> bool:
    return "map<" in t.simpleString() or "variant" in t.simpleString()


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that importance resampling keeps."""
    return _stay(docs, resample(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).where("kept"))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts, that with the largest id."""
    return _stay(docs, group_copies(docs).where("kept"), once=True)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates, that with the least id."""
    return _stay(docs, near_classes(docs).where("first"), once=True)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any benchmark window."""
    return _stay(docs, contamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet")).where("not contaminated"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents, placed in sequences."""
    from ptree_spark import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality", quality), ("exact_dedup", exact), ("near_dedup", near), ("decontaminate", decontaminate), ("pack", packed)]

#: Resampling, banding and packing are beyond SQL; tests compare each stage with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents, each written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
