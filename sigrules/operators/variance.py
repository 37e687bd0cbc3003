"""Rules for a numeric attribute: itemsets whose transactions differ most in its mean."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigrules import schemas
from sigrules.functions import bounds
from sigrules.functions.measures import interclass_variance
from sigrules.operators import counting, lattice
from sigrules.operators.baskets import Baskets, named
from sigrules.operators.engine import MiningResult, TauState
from sigrules.plans.storage import materialize


def mine_variance(baskets: Baskets, tau: float | None = None, n_best: int | None = None, bound: str = "exact", k_max: int = 3, buckets: int = 32) -> MiningResult:
    """Itemsets by interclass variance of ``nu``.

    ``exact`` sorts each itemset's values; ``bucketed`` adds up a fixed number of buckets
    first, and sorts only what these can't decide (two tiers). Transactions with a null nu
    are left out; an empty table gives no rules; sides without transactions have value 0.
    """
    if (tau is None) == (n_best is None):
        raise ValueError("give tau or n_best")
    spark = baskets.rows.sparkSession
    rows = baskets.rows.filter("nu is not null")
    total = rows.agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("nu")).alias("s"), F.min("nu").alias("lo"), F.max("nu").alias("hi")).first()
    n, s = total["n"] or 0, total["s"] or 0.0
    flat = replace(baskets, rows=rows).numbered().select("tid", "w", "nu", F.explode("items").alias("item"))
    long = materialize(flat.select("tid", F.xxhash64("item").alias("sid"), "w", "nu", "item"), "variance-baskets")
    names = materialize(long.select("sid", "item").distinct(), "variance-items")
    where = long.select("tid", "sid", "w", "nu")
    cuts = sorted(set(rows.agg(F.percentile_approx("nu", [k / buckets for k in range(1, buckets)], 10_000)).first()[0])) if n else []
    edges = sorted({total["lo"], *cuts, total["hi"]}) if bound == "bucketed" and n else None
    state = TauState(tau or 0.0, n_best)
    sets = names.select("sid", F.array("sid").alias("ids"))
    levels, trace = [], []
    open_end = False
    for k in range(1, k_max + 1):
        counted = where.groupBy("sid").agg(F.sum("w").alias("x"), F.sum(F.col("w") * F.col("nu")).alias("y"))
        level = materialize(counted.join(sets, "sid").withColumn("value", interclass_variance(n, s, F.col("x"), F.col("y"))), f"variance-{k}")
        before = state.tau
        state.offer([r["value"] for r in level.filter("value > 0").orderBy(F.desc("value")).limit(n_best or 1).select("value").collect()])
        floor = state.tau * (1 - 1e-12)
        rest = where
        if edges is not None and len(edges) > 1:
            loose = bounds.variance_bound_bucketed(where, edges, "sid", "nu", n, s, F.col("w"))
            rest = where.join(loose.filter(F.col("bound") >= floor).select("sid"), "sid", "left_semi")
        exact = materialize(bounds.variance_bound_exact(rest, "sid", "nu", n, s, F.col("w"), cuts).select("sid", "bound"), f"variance-bounds-{k}")
        level = materialize(level.join(exact, "sid", "left"), f"variance-level-{k}")
        kept = level.filter(F.col("bound") >= floor).select("sid", "ids")
        q, p = level.count(), kept.count()
        trace.append((k, q, q, p, float(before), float(state.tau), 0.0, 0.0, bound, 0))
        levels.append(level)
        if not p:
            break
        if k == k_max:
            open_end = True
            break
        next_ = materialize(lattice.next_candidates(kept) if k > 1 else _pairs(kept), f"variance-candidates-{k + 1}")
        links = next_.select("left", "right", "sid")
        first = where.join(counting.small(links, next_.count()).withColumnRenamed("sid", "new"), where["sid"] == F.col("left")).select("tid", "w", "nu", "right", "new")
        where = materialize(first.join(where.select("tid", F.col("sid").alias("right")), ["tid", "right"]).select("tid", F.col("new").alias("sid"), "w", "nu"), f"variance-where-{k + 1}")
        sets = next_.select("sid", "ids")
    out = None
    for level in levels:
        good = level.filter((F.col("value") >= state.tau * (1 - 1e-12)) & (F.col("value") > 0))
        out = good if out is None else out.unionByName(good)
    rules = named(out, names).select(
        "items", F.size("items").alias("k"), F.lit(n).cast("long").alias("n"), F.lit(s).alias("total"), "x", "y",
        (F.col("y") / F.col("x")).alias("mean_in"), F.try_divide(s - F.col("y"), n - F.col("x")).alias("mean_out"), "value", "bound",
    )
    return MiningResult(rules, spark.createDataFrame(trace, schemas.LEVEL_TRACE), state.tau, open_end, n, 0)


def _pairs(kept: DataFrame) -> DataFrame:
    return lattice.next_candidates(kept).select("left", "right", "sid", "ids")
