"""Seeded synthetic baskets with one planted rule, generated by the engine itself.

A basket has a Poisson-distributed size and is filled with patterns: itemsets that share
items with one another, drawn by exponential weights. A drawn pattern loses items, one
after the other, each with its own corruption level's chance. The last pattern that a
basket needs stays whole in half the cases where it is too long, and is left out else.

One pattern, chosen at random, is planted. Its weight is multiplied by ``planted_weight_factor``;
``planted_share`` > 0 puts it, whole, into that share of all baskets besides, which gives
the optimal rule the support that the published tables show.

Every random choice is a hash of (seed, transaction, draw), so the data doesn't depend on
partitioning and any size is made in parallel.
"""

from __future__ import annotations

import math
import random
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sigrules.operators.baskets import Baskets


@dataclass(frozen=True)
class SyntheticSpec:
    n_tx: int = 5000
    avg_tx: int = 20
    avg_pattern: int = 4
    n_patterns: int = 2000
    n_items: int = 1000
    planted_size: int = 4
    planted_weight_factor: float = 2.0
    #: share of transactions that hold the planted pattern whole, beside those that draw it
    planted_share: float = 0.095
    #: draws a transaction may need; those of 20 items need ten on average
    most_draws: int = 60
    seed: int = 7


@dataclass(frozen=True)
class PlantedTruth:
    pattern: tuple[int, ...]
    conclusion: int

    @property
    def assumption(self) -> tuple[str, ...]:
        return tuple(sorted(f"i{k}" for k in self.pattern if k != self.conclusion))


def _poisson(rng: random.Random, mean: float) -> int:
    """At least one."""
    limit, k, p = 2.718281828459045**-mean, 0, 1.0
    while True:
        p *= rng.random()
        if p <= limit:
            return max(k, 1)
        k += 1


def patterns(spec: SyntheticSpec) -> tuple[list[list[int]], list[float], list[float]]:
    """Pattern itemsets that share items with their predecessor, exponential weights, corruption levels."""
    rng = random.Random(spec.seed)
    found: list[list[int]] = []
    for _ in range(spec.n_patterns):
        size = min(_poisson(rng, spec.avg_pattern), spec.n_items)
        own: set[int] = set()
        if found:
            keep = min(len(found[-1]), round(size * min(1.0, rng.expovariate(2.0))))
            own |= set(rng.sample(found[-1], keep))
        while len(own) < size:
            own.add(rng.randrange(spec.n_items))
        found.append(sorted(own))
    weights = [rng.expovariate(1.0) for _ in found]
    total = sum(weights)
    corruption = [min(0.9, max(0.0, rng.gauss(0.5, 0.316))) for _ in found]
    return found, [w / total for w in weights], corruption


def _unit(spec: SyntheticSpec, *parts: Column | str) -> Column:
    """A number in [0, 1) that the parts determine."""
    return F.pmod(F.xxhash64(F.lit(spec.seed), *(F.lit(p) if isinstance(p, str) else p for p in parts)), F.lit(1 << 52)) / F.lit(float(1 << 52))


def generate_planted(spark: SparkSession, spec: SyntheticSpec) -> tuple[Baskets, PlantedTruth]:
    """Baskets with items i0, i1, ... and the conclusion set to the planted pattern's last item."""
    found, weights, corruption = patterns(spec)
    of_size = [k for k, p in enumerate(found) if len(p) == spec.planted_size] or [max(range(len(found)), key=lambda k: len(found[k]))]
    chosen = random.Random(spec.seed + 1).choice(of_size)
    weights[chosen] *= spec.planted_weight_factor
    total = sum(weights)
    edges, run = [], 0.0
    for w in weights:
        edges.append((run / total, (run + w) / total))
        run += w
    table = spark.createDataFrame([(k, lo, hi, found[k], corruption[k]) for k, (lo, hi) in enumerate(edges)], "pattern int, lo double, hi double, members array<int>, corrupt double")
    # the table is bounded by the number of patterns, a parameter; draws meet it by their thousandth first
    cells = 1000
    table = F.broadcast(table.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") * cells).cast("int"), F.floor(F.col("hi") * cells).cast("int")))))
    tx = spark.range(spec.n_tx).withColumnRenamed("id", "tid").withColumn("target", _poisson_of(_unit(spec, F.col("tid"), "size"), spec.avg_tx))
    draw = F.explode(F.sequence(F.lit(1), F.least(F.lit(spec.most_draws), 3 * F.col("target"))))
    draws = tx.withColumn("draw", draw).withColumn("u", _unit(spec, F.col("tid"), F.col("draw"))).withColumn("cell", F.floor(F.col("u") * cells).cast("int"))
    met = draws.join(table, "cell").filter("u >= lo and u < hi")
    # items go while a new number stays below the corruption level: a geometric number of them
    lost = F.when(F.col("corrupt") <= 0, 0).otherwise(F.floor(F.log(_unit(spec, F.col("tid"), F.col("draw"), "lost") + 1e-18) / F.log("corrupt"))).cast("int")
    dealt = F.array_sort(F.transform("members", lambda i: F.struct(F.xxhash64(F.lit(spec.seed), "tid", "draw", i).alias("o"), i.alias("item"))))
    kept = F.slice(F.transform(dealt, lambda s: s["item"]), 1, F.greatest(F.lit(0), F.size("members") - lost))
    parts = met.select("tid", "target", "draw", kept.alias("items")).withColumn("n", F.size("items"))
    before = F.coalesce(F.sum("n").over(W.partitionBy("tid").orderBy("draw").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    fits = (F.col("before") + F.col("n") <= F.col("target")) | (_unit(spec, F.col("tid"), F.col("draw"), "whole") < 0.5)
    drawn = parts.withColumn("before", before).filter((F.col("before") < F.col("target")) & fits).select("tid", F.explode("items").alias("item"))
    planted = tx.filter(_unit(spec, F.col("tid"), "planted") < spec.planted_share).select("tid", F.explode(F.array(*map(F.lit, found[chosen]))).alias("item"))
    rows = drawn.union(planted).groupBy("tid").agg(F.collect_set(F.concat(F.lit("i"), F.col("item").cast("string"))).alias("items"))
    every = tx.select("tid").join(rows, "tid", "left").withColumn("items", F.coalesce("items", F.array().cast("array<string>")))
    target = found[chosen][-1]
    return Baskets.of(every).with_conclusion(items=[f"i{target}"]), PlantedTruth(tuple(found[chosen]), target)


def _poisson_of(u: Column, mean: int) -> Column:
    """The Poisson quantile of a uniform number, at least one."""
    steps, p, run = [], math.exp(-mean), 0.0
    for k in range(4 * mean + 20):
        run += p
        steps.append(run)
        p *= mean / (k + 1)
    return F.greatest(F.lit(1), F.size(F.filter(F.array(*map(F.lit, steps)), lambda s: s <= u)))


def replicated(df: DataFrame, times: int, tid: str = "tid") -> DataFrame:
    """``times`` copies of every transaction with ids of their own: the axis of millions of transactions."""
    return df.withColumn("copy_", F.explode(F.sequence(F.lit(1), F.lit(times)))).withColumn(tid, F.xxhash64(tid, "copy_")).drop("copy_")
