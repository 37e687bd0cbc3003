"""Basket views of the given tables: (tid, items, labels ...)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sigrules.sources.tables import read_table

EXAMPLE = ("abcde", "abde", "ace", "ae", "bce", "be", "cde", "de")


def example8(spark: SparkSession) -> DataFrame:
    """The running example: eight transactions over the items a to e."""
    return spark.createDataFrame([(k, list(t)) for k, t in enumerate(EXAMPLE)], "tid long, items array<string>")


def attribute_items(prefixes: dict[str, str]) -> Column:
    """prefix=value items of columns; a null attribute gives no item."""
    return F.array_compact(F.array(*(F.when(F.col(c).isNotNull(), F.concat(F.lit(f"{p}="), F.col(c).cast("string"))) for p, c in prefixes.items())))


def token_items(text: str | Column) -> Column:
    column = F.col(text) if isinstance(text, str) else text
    return F.array_distinct(F.regexp_extract_all(F.lower(column), F.lit("[a-z]+"), F.lit(0)))


def band_items(column: str, prefix: str, width: float) -> Column:
    return F.concat(F.lit(f"{prefix}="), F.floor(F.col(column) / width).cast("string"))


def docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labelled documents as sets of tokens; toxic, quality."""
    d, lab = read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels")
    return d.select("doc_id", "text").join(lab, "doc_id").select(F.col("doc_id").alias("tid"), token_items("text").alias("items"), "toxic", "quality")


def docs_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = read_table(spark, sf_dir, "documents")
    return d.select(F.col("doc_id").alias("tid"), token_items("text").alias("items"), "lang", F.col("n_chars").cast("double").alias("nu"))


def order_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, orders = read_table(spark, sf_dir, "lineitem"), read_table(spark, sf_dir, "orders")
    sets = lines.groupBy("l_orderkey").agg(F.collect_set(F.concat(F.lit("p="), F.col("l_partkey").cast("string"))).alias("items"))
    return sets.join(orders, sets["l_orderkey"] == orders["o_orderkey"]).select(
        F.col("l_orderkey").alias("tid"), "items", (F.col("o_orderpriority") == "1-URGENT").cast("int").alias("urgent"), F.col("o_totalprice").alias("nu")
    )


def order_attrs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as sets of brands, types, return flags, customer segment and nation; orders without lines count, too."""
    t = {k: read_table(spark, sf_dir, k) for k in ("orders", "lineitem", "part", "customer")}
    lines = t["lineitem"].join(t["part"].select("p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    own = lines.select("l_orderkey", F.explode(attribute_items({"br": "p_brand", "ty": "p_type", "rf": "l_returnflag"})).alias("item"))
    sets = own.groupBy("l_orderkey").agg(F.collect_set("item").alias("own"))
    orders = t["orders"].join(t["customer"].select("c_custkey", "c_mktsegment", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"), "left")
    both = orders.join(sets, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    items = F.concat(F.coalesce("own", F.array().cast("array<string>")), attribute_items({"seg": "c_mktsegment", "nat": "c_nationkey"}))
    return both.select(F.col("o_orderkey").alias("tid"), items.alias("items"), "o_orderpriority", F.col("o_totalprice").alias("nu"))


def line_attrs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines collapsed to attribute tuples with their number w: equal baskets are counted once."""
    t = {k: read_table(spark, sf_dir, k) for k in ("lineitem", "part")}
    joined = t["lineitem"].join(t["part"].select("p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    named = joined.select(
        F.col("l_returnflag").alias("rf"),
        F.col("l_linestatus").alias("ls"),
        F.round(F.col("l_discount") * 100).cast("int").alias("di"),
        F.round(F.col("l_tax") * 100).cast("int").alias("tx"),
        F.year("l_shipdate").alias("yr"),
        F.floor(F.col("l_quantity") / 10).cast("int").alias("qb"),
        F.col("p_type").alias("ty"),
    )
    grouped = named.groupBy(*named.columns).agg(F.count(F.lit(1)).alias("w"))
    items = attribute_items({c: c for c in ("ls", "di", "tx", "yr", "qb", "ty")})
    return grouped.select(F.xxhash64(*named.columns).alias("tid"), items.alias("items"), (F.col("rf") == "R").cast("int").alias("returned"), "w")


def user_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read_table(spark, sf_dir, "events")
    key = F.from_json("props", "k string")["k"].try_cast("int")
    items = F.array_compact(F.array(F.when(F.col("event_type") != "purchase", F.concat(F.lit("ev="), F.col("event_type"))), F.concat(F.lit("kb="), F.floor(key / 20).cast("string")), F.concat(F.lit("hb="), F.floor(F.hour("ts") / 6).cast("string"))))
    rows = e.select("user_id", F.to_date("ts").alias("day"), items.alias("i"), "value", (F.col("event_type") == "purchase").cast("int").alias("p"))
    grouped = rows.groupBy("user_id", "day").agg(F.array_distinct(F.flatten(F.collect_list("i"))).alias("items"), F.max("p").alias("purchase"), F.sum(F.col("value").cast("decimal(18,2)")).cast("double").alias("nu"))
    return grouped.select(F.xxhash64("user_id", F.col("day").cast("string")).alias("tid"), "items", "purchase", "nu", "user_id", "day")


def signs(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read_table(spark, sf_dir, "embeddings")
    items = F.array_compact(F.transform("embedding", lambda v, k: F.when(v > 0, F.concat(F.lit("d"), F.lpad((k + 1).cast("string"), 2, "0")))))
    return e.select(F.col("vec_id").alias("tid"), items.alias("items"), "label")


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = read_table(spark, sf_dir, "conversations")
    rows = c.select("conv_id", "role", F.explode(F.concat(token_items("text"), F.array(F.concat(F.lit("role="), "role")))).alias("item"))
    sets = rows.groupBy("conv_id").agg(F.collect_set(F.when(F.col("item") != "role=system", F.col("item"))).alias("items"), F.max((F.col("role") == "system").cast("int")).alias("has_system"))
    return sets.select(F.col("conv_id").alias("tid"), "items", "has_system")


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read_table(spark, sf_dir, "pages")
    tags = F.transform(F.regexp_extract_all("html", F.lit("<([a-z]+[0-9]?)[ >]"), F.lit(1)), lambda t: F.concat(F.lit("tag="), t))
    host = F.concat(F.lit("host="), F.try_parse_url("url", F.lit("HOST")))
    scheme = F.concat(F.lit("scheme="), F.try_parse_url("url", F.lit("PROTOCOL")))
    return p.select(F.col("page_id").alias("tid"), F.array_distinct(F.array_compact(F.concat(tags, F.array(host, scheme)))).alias("items"), F.col("html").contains('lang="en"').cast("int").alias("english"))


def benchmarked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as token sets; ``leak``: one of the benchmark's texts stands in it (items joined by their first eight words)."""
    d, b = read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark")
    eight = lambda words: F.transform(F.sequence(F.lit(0), F.greatest(F.size(words) - 8, F.lit(0))), lambda k: F.xxhash64(F.array_join(F.slice(words, k + 1, 8), " ")))
    # the words are bound once: inside the inner function they would be split again for each key
    keys = F.flatten(F.transform(F.array(F.split("text", r"\s+")), eight))
    keyed = d.select("doc_id", F.explode(F.array_distinct(keys)).alias("key"))
    items = b.select(F.col("text").alias("item_text"), F.xxhash64(F.array_join(F.slice(F.split("text", r"\s+"), 1, 8), " ")).alias("key"))
    maybe = keyed.join(items, "key").select("doc_id", "item_text")
    hits = d.select("doc_id", "text").join(maybe, "doc_id").filter(F.contains("text", "item_text")).select("doc_id").distinct().withColumn("hit", F.lit(1))
    return d.join(hits, "doc_id", "left").select(F.col("doc_id").alias("tid"), token_items("text").alias("items"), F.coalesce("hit", F.lit(0)).alias("leak"))


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    c, n, r = (read_table(spark, sf_dir, k) for k in ("customer", "nation", "region"))
    joined = c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.select(F.col("c_custkey").alias("tid"), attribute_items({"seg": "c_mktsegment", "nat": "n_name", "reg": "r_name"}).alias("items"), F.col("c_acctbal").alias("nu"))
