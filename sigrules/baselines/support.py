"""Support-first baselines: frequent itemsets, rule derivation, constraints, support-then-measure, in DataFrames and in SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sigrules import schemas
from sigrules.functions import measures as ms
from sigrules.operators import counting, engine, lattice
from sigrules.operators.baskets import Baskets, named
from sigrules.plans.storage import materialize


@dataclass
class FrequentResult:
    itemsets: DataFrame  # items, k, x, support (and y where there is a conclusion)
    trace: DataFrame
    n: int


def mine_frequent(baskets: Baskets, min_support: float, k_max: int = 3, item_filter: Column | None = None, level_filter: Callable[[DataFrame], DataFrame] | None = None) -> FrequentResult:
    """All itemsets with at least this support, level by level; support never grows with the itemset.

    ``item_filter`` and ``level_filter`` take further conditions that hold for all subsets
    of whatever they hold for, the first on ``item``, the second on a level (sid, ids, x, y).
    """
    spark = baskets.rows.sparkSession
    rows = baskets.rows if "c" in baskets.rows.columns else baskets.rows.withColumn("c", F.lit(0))
    n = rows.agg(F.sum("w").alias("n")).first()["n"] or 0
    flat = rows.select("tid", "w", "c", F.explode("items").alias("item"))
    if item_filter is not None:
        flat = flat.filter(item_filter)
    long = materialize(flat.withColumn("sid", F.xxhash64("item")), "frequent-baskets")
    names = long.select("sid", "item").distinct()
    least = min_support * n * (1 - 1e-12)
    occ, candidates, n_candidates, out, trace = long.select("tid", "sid", "w", "c"), None, 0, None, []
    for k in range(1, k_max + 1):
        if k == 1:
            counted = counting.level_one(occ)
        elif k == 2:
            counted = counting.pairs_by_combination(occ).withColumn("sid", F.xxhash64("ids"))
        else:
            counted = counting.by_occurrence(occ, candidates, n_candidates).withColumn("sid", F.xxhash64("ids"))
        level = materialize(counted.select("sid", "ids", "x", "y"), f"frequent-all-{k}")
        large = level.filter(F.col("x") >= least)
        if level_filter is not None:
            large = level_filter(large)
        large = materialize(large, f"frequent-{k}")
        q, p = level.count(), large.count()
        trace.append((k, n_candidates if k > 1 else q, q, p, float(least), float(least), 0.0, 0.0, "support", 0))
        out = large if out is None else out.unionByName(large)
        if not p or k == k_max:
            break
        if k == 1:
            occ = materialize(occ.join(counting.small(large.select("sid"), p), "sid"), "frequent-occ-1")
            n_candidates = p * (p - 1) // 2
        else:
            links = engine._links(large) if k == 2 else candidates.join(large.select("sid"), "sid", "left_semi").select("left", "right", "sid")
            occ = materialize(counting.occurrences(occ, links, p), f"frequent-occ-{k}")
            candidates = materialize(lattice.next_candidates(large.select("sid", "ids")), f"frequent-candidates-{k + 1}")
            n_candidates = candidates.count()
            if not n_candidates:
                break
    itemsets = named(out, names).select("items", F.size("items").alias("k"), "x", "y", ms.support(F.col("x"), n).alias("support"))
    return FrequentResult(itemsets, spark.createDataFrame(trace, schemas.LEVEL_TRACE), n)


def derive_rules(frequent: DataFrame, min_confidence: float, n: int) -> DataFrame:
    """Every split of every frequent itemset into I => J with enough confidence: lhs, rhs, support, confidence, lift."""
    start = F.array(F.array().cast("array<string>"))
    subsets = F.aggregate("items", start, lambda acc, i: F.concat(acc, F.transform(acc, lambda s: F.concat(s, F.array(i)))))
    splits = frequent.filter("k > 1").select("items", "x", F.explode(subsets).alias("lhs")).filter((F.size("lhs") > 0) & (F.size("lhs") < F.size("items")))
    splits = splits.withColumn("rhs", F.array_except("items", "lhs"))
    counts = frequent.select(F.col("items").alias("key"), F.col("x").alias("count"))
    left = splits.join(counts.select(F.col("key").alias("lhs"), F.col("count").alias("x_lhs")), "lhs")
    both = left.join(counts.select(F.col("key").alias("rhs"), F.col("count").alias("x_rhs")), "rhs")
    rules = both.select("lhs", "rhs", "x", ms.support(F.col("x"), n).alias("support"), ms.confidence(F.col("x"), F.col("x_lhs")).alias("confidence"), ms.lift(n, F.col("x_rhs"), F.col("x_lhs"), F.col("x")).alias("lift"))
    return rules.filter(F.col("confidence") >= min_confidence - 1e-12)


def mine_constrained(baskets: Baskets, min_support: float, k_max: int = 3, allowed: list[str] | None = None, item_price: DataFrame | None = None, max_price: float | None = None) -> FrequentResult:
    """Frequent itemsets under further anti-monotone constraints: a set of allowed items, the largest price at most a limit.

    Both hold for an itemset just when they hold for all its items, so they prune before level one.
    """
    if item_price is not None:
        cheap = item_price.filter(F.col("price") <= max_price).select("item")
        flat = baskets.rows.select("*", F.explode_outer("items").alias("item"))
        met = flat.join(cheap.withColumn("ok_", F.lit(1)), "item", "left")
        keys = [c for c in baskets.rows.columns if c != "items"]
        rows = met.groupBy(*keys).agg(F.collect_set(F.when(F.col("ok_") == 1, F.col("item"))).alias("items"))
        baskets = Baskets(rows, baskets.conclusion)
    if allowed is not None:
        baskets = baskets.only(include=allowed)
    return mine_frequent(baskets, min_support, k_max)


def mine_support_then_measure(baskets: Baskets, min_support: float, tau: float, measure: str = "chi2", k_max: int = 2) -> DataFrame:
    """Frequent itemsets first, the measure second: loses significant itemsets of small support."""
    total = baskets.rows.agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("c")).alias("m")).first()
    found = mine_frequent(baskets, min_support, k_max).itemsets
    value = ms.MEASURES[measure].value(total["n"], total["m"], F.col("x"), F.col("y"))
    return found.withColumn("value", value).filter(F.col("value") >= tau)


def mine_frequent_sql(spark: SparkSession, baskets: Baskets, min_support: float) -> DataFrame:
    """The first two levels as one declarative statement: the item filter comes before the self-join."""
    baskets.rows.createOrReplaceTempView("sigrules_baskets")
    return spark.sql(
        f"""
        WITH size AS (SELECT sum(w) AS n FROM sigrules_baskets),
        long AS (SELECT tid, w, explode(items) AS item FROM sigrules_baskets),
        ones AS (SELECT item, sum(w) AS x FROM long GROUP BY item HAVING sum(w) >= {min_support} * (SELECT n FROM size)),
        kept AS (SELECT l.tid, l.w, l.item FROM long l LEFT SEMI JOIN ones o ON l.item = o.item),
        twos AS (
            SELECT a.item AS i, b.item AS j, sum(a.w) AS x FROM kept a JOIN kept b ON a.tid = b.tid AND a.item < b.item
            GROUP BY a.item, b.item HAVING sum(a.w) >= {min_support} * (SELECT n FROM size)
        )
        SELECT array(item) AS items, 1 AS k, x FROM ones
        UNION ALL
        SELECT array(i, j) AS items, 2 AS k, x FROM twos
        """
    )
