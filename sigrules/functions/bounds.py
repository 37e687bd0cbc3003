"""Upper bounds of a measure over all supersets of an itemset.

A superset's point (x', y') lies in the parallelogram (0, 0), (y, y), (x, y), (x - y, 0),
and the measure is convex with its minimum on the independence line, so no superset
exceeds the larger of its values at (y, y) and (x - y, 0). Both terms grow with their one
count, hence a bound that reaches tau is the same as: y is at least one threshold, or x - y
is at least another. These integers are what the search filters by.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sigrules.functions.measures import MEASURES, ColumnLike, _c, interclass_variance

GUARD = 1e-12


def superset_bound(measure: str, n: ColumnLike, m: ColumnLike, x: ColumnLike, y: ColumnLike) -> Column:
    value = MEASURES[measure].value
    return F.greatest(value(n, m, y, y), value(n, m, _c(x) - _c(y), F.lit(0)))


def positive_bound(measure: str, n: ColumnLike, m: ColumnLike, y: ColumnLike) -> Column:
    """Over supersets that are positively correlated with the conclusion."""
    return MEASURES[measure].value(n, m, y, y)


def count_thresholds(measure: str, n: int, m: int, tau: float) -> tuple[int, int]:
    """The least y with value(y, y) >= tau, and the least k = x - y with value(k, 0) >= tau.

    A count that no transaction set can reach (m + 1, n - m + 1) stands for "never".
    """
    scalar = MEASURES[measure].scalar
    floor = tau * (1 - GUARD) if tau > 0 else tau

    def least(high: int, reaches) -> int:
        if not reaches(high):
            return high + 1
        low = 0
        while low < high:
            mid = (low + high) // 2
            low, high = (low, mid) if reaches(mid) else (mid + 1, high)
        return low

    return least(m, lambda y: scalar(n, m, y, y) >= floor), least(n - m, lambda k: scalar(n, m, k, 0) >= floor)


def variance_bound_exact(rows: DataFrame, key: str = "itemset_id", nu: str = "nu", n: ColumnLike = 0, total: ColumnLike = 0.0, weight: Column | None = None, cuts: Sequence[float] = ()) -> DataFrame:
    """key, x, y, bound: the most interclass variance that any subset of each key's rows reaches.

    The best subset is a prefix or suffix of the rows in the order of nu. Rows with equal
    nu are added up first, so a cut never parts them, and one sort per key serves all cuts.
    ``cuts`` (ascending values of nu) deal a frequent key over len(cuts) + 1 sorts: sums up
    to each part come from the parts' totals, and prefixes are formed within a part only.
    """
    weight = F.lit(1).cast("long") if weight is None else weight
    part = F.lit(0)
    for k, cut_at in enumerate(cuts, 1):
        part = F.when(F.col(nu) >= cut_at, k).otherwise(part)
    points = rows.groupBy(key, F.col(nu).alias("nu_")).agg(F.sum(weight).alias("c"), F.sum(weight * F.col(nu)).alias("s")).withColumnRenamed("nu_", nu).withColumn("part_", part)
    parts = points.groupBy(key, "part_").agg(F.sum("c").alias("c"), F.sum("s").alias("s"))
    earlier = W.partitionBy(key).orderBy("part_").rowsBetween(W.unboundedPreceding, -1)  # len(cuts) + 1 rows at most
    whole = W.partitionBy(key)
    base = parts.select(key, "part_", F.coalesce(F.sum("c").over(earlier), F.lit(0)).alias("c0"), F.coalesce(F.sum("s").over(earlier), F.lit(0.0)).alias("s0"), F.sum("c").over(whole).alias("x"), F.sum("s").over(whole).alias("y"))
    before = W.partitionBy(key, "part_").orderBy(nu).rowsBetween(W.unboundedPreceding, -1)
    cut = points.join(base, [key, "part_"]).select(
        key,
        (F.col("c0") + F.coalesce(F.sum("c").over(before), F.lit(0))).alias("cp"),
        (F.col("s0") + F.coalesce(F.sum("s").over(before), F.lit(0.0))).alias("sp"),
        "x",
        "y",
    )
    best = F.greatest(interclass_variance(n, total, F.col("cp"), F.col("sp")), interclass_variance(n, total, F.col("x") - F.col("cp"), F.col("y") - F.col("sp")))
    return cut.groupBy(key).agg(F.first("x").alias("x"), F.first("y").alias("y"), F.max(best).alias("bound"))


def variance_bound_bucketed(rows: DataFrame, edges: list[float], key: str = "itemset_id", nu: str = "nu", n: ColumnLike = 0, total: ColumnLike = 0.0, weight: Column | None = None) -> DataFrame:
    """A looser bound from counts and sums per nu-bucket: mergeable, and without a sort of rows.

    ``edges`` are the buckets' limits, lowest and highest included. Within a bucket the
    hull of achievable points lies inside the triangle of the bucket's chord and the two
    lines with its limits as slopes, so the corner where these meet is tried as well.
    """
    weight = F.lit(1).cast("long") if weight is None else weight
    lows, highs = F.array(*map(F.lit, edges[:-1])), F.array(*map(F.lit, edges[1:]))
    where = F.lit(0)
    for k, edge in enumerate(edges[1:-1], 1):
        where = F.when(F.col(nu) >= edge, k).otherwise(where)
    points = rows.withColumn("bucket", where).groupBy(key, "bucket").agg(F.sum(weight).alias("c"), F.sum(weight * F.col(nu)).alias("s"))
    before = W.partitionBy(key).orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    whole = W.partitionBy(key)
    cut = points.select(
        key,
        F.coalesce(F.sum("c").over(before), F.lit(0)).alias("cp"),
        F.coalesce(F.sum("s").over(before), F.lit(0.0)).alias("sp"),
        "c",
        "s",
        F.sum("c").over(whole).alias("x"),
        F.sum("s").over(whole).alias("y"),
        F.element_at(lows, F.col("bucket") + 1).alias("lo"),
        F.element_at(highs, F.col("bucket") + 1).alias("hi"),
    )
    value = lambda a, b: interclass_variance(n, total, a, b)
    c, s, lo, hi = (F.col(k) for k in ("c", "s", "lo", "hi"))
    # ascending from the prefix with slope lo, descending to the bucket's end with slope hi, and the mirror image
    low_part = F.when(hi > lo, F.greatest(F.lit(0.0), F.least(c.cast("double"), (hi * c - s) / (hi - lo)))).otherwise(c.cast("double"))
    high_part = c - low_part
    ups = [value(F.col("cp"), F.col("sp")), value(F.col("x") - F.col("cp"), F.col("y") - F.col("sp")), value(F.col("cp") + low_part, F.col("sp") + lo * low_part), value(F.col("x") - F.col("cp") - low_part, F.col("y") - F.col("sp") - lo * low_part), value(F.col("cp") + c, F.col("sp") + s)]
    del high_part
    return cut.groupBy(key).agg(F.first("x").alias("x"), F.first("y").alias("y"), F.max(F.greatest(*ups)).alias("bound"))
