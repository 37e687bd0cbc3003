"""Readers of tables and of baskets in their usual encodings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_baskets(spark: SparkSession, path: str, fmt: str = "text", separator: str = " ", tid: str = "tid", item: str = "item") -> DataFrame:
    """(tid, items) from ``text`` (a basket a line), ``json`` (tid, items) or ``csv`` (tid, item rows)."""
    if fmt == "text":
        rows = spark.read.text(path).select(F.xxhash64("value", F.monotonically_increasing_id()).alias("tid"), F.split("value", separator).alias("items"))
        return rows.withColumn("items", F.filter("items", lambda x: x != ""))
    if fmt == "json":
        return spark.read.schema("tid long, items array<string>").json(path)
    if fmt == "csv":
        rows = spark.read.schema("tid long, item string").csv(path, header=True)
        return from_long(rows, "tid", "item")
    raise ValueError(f"unknown basket format {fmt}")


def from_long(rows: DataFrame, tid: str, item: str) -> DataFrame:
    return rows.groupBy(F.col(tid).alias("tid")).agg(F.collect_set(item).alias("items"))


def from_matrix(matrix: DataFrame, tid: str, columns: list[str]) -> DataFrame:
    """A 0/1 table: a column is an item, present where it is 1."""
    items = F.array_compact(F.array(*(F.when(F.col(c) == 1, F.lit(c)) for c in columns)))
    return matrix.select(F.col(tid).alias("tid"), items.alias("items"))


def stream_table(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).parquet(path)


def write_rules(rules: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Rules as Parquet partitioned by conclusion and size, or as JSON or CSV with joined items."""
    if fmt == "parquet":
        rules.write.mode("overwrite").partitionBy("conclusion", "k").parquet(path)
    elif fmt == "json":
        rules.write.mode("overwrite").json(path)
    elif fmt == "csv":
        rules.withColumn("items", F.concat_ws("|", "items")).write.mode("overwrite").csv(path, header=True)
    else:
        raise ValueError(f"unknown rule format {fmt}")
