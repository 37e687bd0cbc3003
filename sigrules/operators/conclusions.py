"""Many conclusions at once: itemset supports are counted in one pass and shared."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigrules.functions import bounds
from sigrules.functions import measures as ms
from sigrules.operators.baskets import Baskets
from sigrules.plans.storage import materialize


def _met(baskets: Baskets, conclusions: list[str] | None):
    """What one counting scan gives for all conclusions: n, the long form, item sizes, the conclusions' sizes and places, and pairs that meet."""
    n = baskets.rows.agg(F.sum("w").alias("n")).first()["n"] or 0
    long = materialize(baskets.numbered().select("tid", "w", F.explode("items").alias("item")), "all-conclusions")
    sizes = materialize(long.groupBy("item").agg(F.sum("w").alias("x")), "item-counts")
    wanted = sizes if conclusions is None else sizes.filter(F.col("item").isin(conclusions))
    wanted = wanted.filter((F.col("x") > 0) & (F.col("x") < n)).select(F.col("item").alias("conclusion"), F.col("x").alias("m"))
    ends = long.join(wanted.select(F.col("conclusion").alias("item")), "item", "left_semi").select("tid", F.col("item").alias("conclusion"))
    met = long.join(ends, "tid").filter("item <> conclusion")
    y1 = met.groupBy("conclusion", "item").agg(F.sum("w").alias("y"))
    seen = y1.join(wanted, "conclusion").join(sizes, "item").select("conclusion", "item", "m", "x", "y")
    return n, long, sizes, wanted, ends, y1, seen


def mine_top_conclusions(baskets: Baskets, measure: str = "chi2", n_best: int = 1, conclusions: list[str] | None = None, k_max: int = 2) -> DataFrame:
    """The n best rules over all conclusions, and those that tie with the last: one cutoff is shared, and raised early.

    Pairs that meet give the cutoff its first value, so itemsets of a conclusion whose rules
    are all weaker than another's are never made. Fewer than n pairs that meet leave it at 0.
    """
    n, *_, seen = _met(baskets, conclusions)
    value = ms.MEASURES[measure].value(n, F.col("m"), F.col("x"), F.col("y"))
    first = seen.select(value.alias("value")).orderBy(F.desc("value")).limit(n_best).collect()
    tau = first[-1]["value"] * (1 - 1e-12) if len(first) == n_best else 0.0
    rules = materialize(mine_all_conclusions(baskets, measure, tau, conclusions, k_max), "top-conclusions")
    best = rules.orderBy(F.desc("value")).limit(n_best).agg(F.min("value").alias("least"))
    return rules.join(F.broadcast(best), F.col("value") >= F.col("least") * (1 - 1e-12)).drop("least")  # best: one row


def mine_all_conclusions(baskets: Baskets, measure: str = "chi2", tau: float = 3.841458820694124, conclusions: list[str] | None = None, k_max: int = 1) -> DataFrame:
    """conclusion, items, n, m, x, y, value: rules I => {c} with |I| up to k_max (1 or 2) for every given item c.

    y of (I, c) is the support of I and c together, so one counting scan serves all
    conclusions; itemsets of two are made from pairs that the bound promises only.
    """
    if k_max not in (1, 2):
        raise ValueError("assumptions of one or two items")
    n, long, sizes, wanted, ends, y1, seen = _met(baskets, conclusions)
    value = lambda: ms.MEASURES[measure].value(n, F.col("m"), F.col("x"), F.col("y"))
    # a pair that never meets has y = 0, and its value hangs on its two sizes alone: distinct sizes are
    # compared (at most twice as many pairs as rows of ``long``), and those that promise enough are filled
    promise = F.greatest(value(), bounds.superset_bound(measure, n, F.col("m"), F.col("x"), F.col("y"))) if k_max == 2 else value()
    classes = wanted.select("m").distinct().crossJoin(sizes.select("x").distinct()).withColumn("y", F.lit(0)).filter(promise >= tau)
    apart = classes.join(wanted, "m").join(sizes, "x").filter("item <> conclusion").join(y1, ["conclusion", "item"], "left_anti")
    base = seen.unionByName(apart.select("conclusion", "item", "m", "x", "y"))
    one = base.withColumn("value", value())
    out = one.filter(F.col("value") >= tau).select("conclusion", F.array("item").alias("items"), F.lit(n).cast("long").alias("n"), "m", "x", "y", "value")
    if k_max == 1:
        return out
    kept = materialize(one.filter(bounds.superset_bound(measure, n, F.col("m"), F.col("x"), F.col("y")) >= tau).select("conclusion", "item"), "all-kept")
    pairs_x = long.alias("a").join(long.select("tid", F.col("item").alias("other")).alias("b"), "tid").filter("item < other")
    x2 = materialize(pairs_x.groupBy("item", "other").agg(F.sum("w").alias("x")), "pair-counts")
    triples = pairs_x.join(ends, "tid").filter("conclusion <> item and conclusion <> other")
    y2 = triples.groupBy("conclusion", "item", "other").agg(F.sum("w").alias("y"))
    pairs = kept.join(kept.withColumnRenamed("item", "other"), "conclusion").filter("item < other").join(x2, ["item", "other"]).join(y2, ["conclusion", "item", "other"], "left").join(wanted, "conclusion").withColumn("y", F.coalesce("y", F.lit(0)))
    two = pairs.withColumn("value", value()).filter(F.col("value") >= tau)
    return out.unionByName(two.select("conclusion", F.array("item", "other").alias("items"), F.lit(n).cast("long").alias("n"), "m", "x", "y", "value"))
