"""Strongly collective itemsets: closed downwards by definition, hence stricter than significance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.operators.baskets import Baskets
from sigrules.plans.storage import materialize


def strength(violation: Column, expected: Column) -> Column:
    """(1 - v) / (1 - E[v]) * E[v] / v; null where nothing ever violates."""
    return F.try_divide((1 - violation) * expected, (1 - expected) * violation)


def mine_collective(baskets: Baskets, gamma: float, k_max: int = 2) -> DataFrame:
    """items, x (all), any, strength of itemsets with two or three items that are strong, like all their subsets of two or more.

    A transaction violates an itemset if it holds some but not all of it. Pr(any) comes by
    inclusion and exclusion from the supports.
    """
    n = baskets.rows.agg(F.sum("w").alias("n")).first()["n"] or 0
    long = materialize(baskets.rows.select("tid", "w", F.explode("items").alias("item")), "collective")
    ones = materialize(long.groupBy("item").agg(F.sum("w").alias("x")), "collective-1")
    pair_rows = long.join(long.select("tid", F.col("item").alias("other")), "tid").filter("item < other")
    pairs = pair_rows.groupBy("item", "other").agg(F.sum("w").alias("x"))
    a, b = ones.select("item", F.col("x").alias("xa")), ones.select(F.col("item").alias("other"), F.col("x").alias("xb"))
    p = lambda c: F.col(c) / F.lit(float(n))
    known = pairs.join(a, "item").join(b, "other").withColumn("any", F.col("xa") + F.col("xb") - F.col("x"))
    v = p("any") - p("x")
    expected = 1 - p("xa") * p("xb") - (1 - p("xa")) * (1 - p("xb"))
    two = materialize(known.withColumn("strength", strength(v, expected)).filter(F.coalesce(F.col("strength"), F.lit(float("inf"))) >= gamma), "collective-2")
    out = two.select(F.array("item", "other").alias("items"), "x", "any", "strength")
    if k_max < 3:
        return out
    e = two.select("item", "other", "x")
    tri = e.alias("p").join(e.alias("q"), F.col("p.item") == F.col("q.item")).filter("p.other < q.other").select(F.col("p.item").alias("i"), F.col("p.other").alias("j"), F.col("q.other").alias("k"), F.col("p.x").alias("xij"), F.col("q.x").alias("xik"))
    tri = tri.join(e.select(F.col("item").alias("j"), F.col("other").alias("k"), F.col("x").alias("xjk")), ["j", "k"])
    hold = tri.join(long.select("tid", "w", F.col("item").alias("i")), "i").join(long.select("tid", F.col("item").alias("j")), ["tid", "j"]).join(long.select("tid", F.col("item").alias("k")), ["tid", "k"])
    x3 = hold.groupBy("i", "j", "k").agg(F.sum("w").alias("x"))
    for name in "ijk":
        tri = tri.join(ones.select(F.col("item").alias(name), F.col("x").alias(f"x{name}")), name)
    full = tri.join(x3, ["i", "j", "k"], "left").withColumn("x", F.coalesce("x", F.lit(0)))
    full = full.withColumn("any", F.expr("xi + xj + xk - xij - xik - xjk + x"))
    expected = 1 - p("xi") * p("xj") * p("xk") - (1 - p("xi")) * (1 - p("xj")) * (1 - p("xk"))
    three = full.withColumn("strength", strength(p("any") - p("x"), expected)).filter(F.coalesce(F.col("strength"), F.lit(float("inf"))) >= gamma)
    return out.unionByName(three.select(F.array("i", "j", "k").alias("items"), "x", "any", "strength"))
