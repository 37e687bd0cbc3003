"""The experiment workloads: optimisation over growing data and growing item universes."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigrules.operators import compare, engine
from sigrules.operators.baskets import Baskets, encode
from sigrules.sources import views
from sigrules.sources.synth import SyntheticSpec, generate_planted


def planted_run(spark: SparkSession, spec: SyntheticSpec, k_max: int | None = None) -> DataFrame:
    """The per-level trace of the best-rule search, whether its optimum is the planted rule or lies in it, and the seconds."""
    baskets, truth = generate_planted(spark, spec)
    enc = encode(baskets)
    began = time.time()
    result = engine.mine_top(enc, "chi2", 1, k_max=k_max)
    best = [r["items"] for r in result.rules.select("items").limit(1000).collect()]
    seconds = time.time() - began
    whole, inside = list(truth.assumption) in [sorted(b) for b in best], any(set(b) <= set(truth.assumption) for b in best)
    return result.trace.select(F.lit(spec.n_tx).alias("n_tx"), F.lit(spec.n_items).alias("n_items"), "*", F.lit(whole).alias("planted_recovered"), F.lit(inside).alias("optimum_in_planted"), F.lit(seconds).alias("seconds"))


def transactions_axis(spark: SparkSession, sizes: tuple[int, ...] = (5000, 10000, 20000, 40000, 80000), spec: SyntheticSpec | None = None) -> tuple[DataFrame, dict]:
    return _axis(spark, [replace(spec or SyntheticSpec(), n_tx=n) for n in sizes], "n_tx")


def items_axis(spark: SparkSession, sizes: tuple[int, ...] = (1000, 10000, 20000, 40000, 100000), spec: SyntheticSpec | None = None) -> tuple[DataFrame, dict]:
    return _axis(spark, [replace(spec or SyntheticSpec(n_tx=1000), n_items=n) for n in sizes], "n_items")


def published_columns(run: DataFrame) -> DataFrame:
    """One row for each point of an axis: the sizes |Q_k| and |P_k| and the least supports of the first three levels, and the invariants."""
    sizes = [F.max(F.when(F.col("level") == k, F.col(c))).alias(f"{n}_{k}") for k in (1, 2, 3) for c, n in (("q_logical", "q"), ("p_size", "p"))]
    least = [F.round(F.max(F.when(F.col("level") == k, F.col(f"min_support_{n}"))), 6).alias(f"min_support_{n}_{k}") for k in (1, 2, 3) for n in ("q", "p")]
    out = run.groupBy("n_tx", "n_items").agg(*sizes, *least, F.max("planted_recovered").alias("planted_recovered"), F.max("optimum_in_planted").alias("optimum_in_planted"), F.max("seconds").alias("seconds"))
    pairs = F.coalesce(F.col("q_2") == F.col("p_1") * (F.col("p_1") - 1) / 2, F.lit(True))
    return out.withColumn("q_2_is_all_pairs_of_p_1", pairs).orderBy("n_tx", "n_items")


def _axis(spark: SparkSession, specs: list[SyntheticSpec], axis: str) -> tuple[DataFrame, dict]:
    out, points = None, []
    for spec in specs:
        run = planted_run(spark, spec)
        points.append((getattr(spec, axis), run.first()["seconds"]))
        out = run if out is None else out.unionByName(run)
    return out, compare.fit_linearity(points)


def docs_vocabulary_axis(spark: SparkSession, sf_dir: str, sizes: tuple[int | None, ...] = (1000, 10000, None), k_max: int = 2) -> DataFrame:
    """Few baskets, many items: the vocabulary capped by document frequency, or whole."""
    rows = views.docs(spark, sf_dir)
    frequency = rows.select(F.explode("items").alias("item")).groupBy("item").count()
    out = None
    for size in sizes:
        b = rows
        if size is not None:
            top = frequency.orderBy(F.desc("count"), "item").limit(size)
            kept = rows.select("tid", F.explode("items").alias("item")).join(F.broadcast(top.select("item")), "item").groupBy("tid").agg(F.collect_list("item").alias("items"))
            b = rows.drop("items").join(kept, "tid", "left").withColumn("items", F.coalesce("items", F.array().cast("array<string>")))
        result = engine.mine_top(Baskets.of(b, keep=("toxic",)).with_conclusion(expr=F.col("toxic") == 1, name="toxic"), k_max=k_max)
        part = result.trace.withColumn("vocabulary", F.lit(size or -1))
        out = part if out is None else out.unionByName(part)
    return out
