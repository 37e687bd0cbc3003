"""A training corpus from documents: rules, line dedup, near duplicates, decontamination, packing.

Every stage works on what its predecessor kept and takes (spark, docs, sf_dir); its
result is written as Parquet and reread. All stages but the last return the columns of
``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigrules.llm.decontamination import clean_documents
from sigrules.llm.line_dedup import dedup_lines
from sigrules.llm.ngram_join import keep_one
from sigrules.llm.packing import pack
from sigrules.llm.quality_rules import keep_good
from sigrules.plans.storage import materialize

NEAR_WORDS, NEAR_PERCENT = 5, 80


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go."""
    return keep_good(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go from all documents but their first; a document of which nothing is left goes."""
    done = dedup_lines(docs)
    emptied = (F.col("n_lines_dropped") > 0) & ~F.col("text").rlike(r"[^\x20\x09-\x0D]")
    return done.filter(~F.coalesce(emptied, F.lit(False))).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return keep_one(docs, NEAR_WORDS, NEAR_PERCENT)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The places of all documents' pieces in training sequences."""
    from sigrules import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("packing", packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, applied to documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs


#: SQL can express neither the SimHash and sketch stages nor the tokenizer's ids.
ORACLE_SQL = None
