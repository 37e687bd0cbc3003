"""Other searches for the optimum: best-first over a tree, the border, its convex hull, and numeric ranges."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sigrules.functions import bounds
from sigrules.functions import measures as ms
from sigrules.operators import counting, lattice
from sigrules.operators.baskets import Baskets, encode
from sigrules.operators.engine import as_rules
from sigrules.plans.storage import materialize


def mine_best_first(baskets: Baskets, measure: str = "chi2", n_best: int = 1, batch: int = 64, k_max: int = 4) -> tuple[DataFrame, dict]:
    """Expand the open itemsets with the largest bounds first, ``batch`` of them in one job a round, until none can count.

    An itemset is extended by items after its last one, so each is met once; what stands
    beside the nodes in their transactions is counted, so no candidates are made. Only the
    n best and the itemsets whose bounds reach the n-th best value come to the driver: the
    heap of open nodes, which every best-first search keeps. A table without a transaction
    that holds the conclusion, or without one that lacks it, raises ConclusionDegenerateError.
    Of itemsets that tie with the n-th best value, those met first are kept.
    """
    enc = encode(baskets)
    n, m, scalar = enc.n, enc.m, ms.MEASURES[measure].scalar
    spark = enc.long.sparkSession
    x, y = F.col("x"), F.col("y")
    best: list[tuple[float, tuple, int, int]] = []
    open_: list[tuple[float, tuple]] = []
    seen = 0

    def take(level: DataFrame, extendable: bool) -> None:
        nonlocal seen
        level = materialize(level.withColumn("value", ms.MEASURES[measure].value(n, m, x, y)), "best-first")
        seen += level.count()
        for r in level.orderBy(F.desc("value"), F.concat_ws(",", F.col("ids").cast("array<string>"))).limit(n_best).collect():
            heapq.heappush(best, (scalar(n, m, r["x"], r["y"]), tuple(r["ids"]), r["x"], r["y"]))
            if len(best) > n_best:
                heapq.heappop(best)
        if extendable:
            floor = best[0][0] if len(best) == n_best else 0.0
            kept = level.filter(lattice.promising(bounds.count_thresholds(measure, n, m, floor), False))
            for r in kept.toLocalIterator():
                heapq.heappush(open_, (-max(scalar(n, m, r["y"], r["y"]), scalar(n, m, r["x"] - r["y"], 0)), tuple(r["ids"])))

    def due() -> bool:
        return bool(open_) and (len(best) < n_best or -open_[0][0] >= best[0][0])

    singles = materialize(counting.level_one(enc.long).select("ids", "x", "y"), "best-first-items")
    take(singles, k_max > 1)
    rounds = 0
    while due():
        rounds += 1
        nodes = []
        while due() and len(nodes) < batch:
            nodes.append(heapq.heappop(open_)[1])
        by_size: dict[int, list] = {}
        for ids in nodes:
            by_size.setdefault(len(ids), []).append(ids)
        # an extension can only count if its last item's own bound does
        floor = best[0][0] if len(best) == n_best else 0.0
        last = singles.filter(lattice.promising(bounds.count_thresholds(measure, n, m, floor), False)).select(F.col("ids")[0].alias("sid"))
        for size, own in sorted(by_size.items()):
            flat = F.broadcast(spark.createDataFrame([(list(ids), i) for ids in own for i in ids], "node array<long>, sid long"))  # batch * k_max rows
            held = enc.long.join(flat, "sid").groupBy("node", "tid").agg(F.count(F.lit(1)).alias("have")).filter(F.col("have") == size)
            beside = held.join(enc.long, "tid").filter(F.col("sid") > F.element_at("node", -1)).join(last, "sid", "left_semi")
            kids = beside.groupBy("node", "sid").agg(*counting.sums()).select(F.concat("node", F.array("sid")).alias("ids"), "x", "y")
            take(kids, size + 1 < k_max)
    rows = [(list(ids), x, y, value) for value, ids, x, y in best]
    level = spark.createDataFrame(rows, "ids array<long>, x long, y long, value double")
    return as_rules(level, enc, measure), {"rounds": rounds, "nodes_counted": seen, "open_left": len(open_)}


def border(points: DataFrame) -> DataFrame:
    """Points (x, y) that no other dominates: for no other is x - y no larger and y no smaller, or the reverse.

    The optimum of a measure that grows with y and falls with x - y, or the other way
    round, is one of them. One pass by a running maximum over the distinct points. Repeated
    points count once; no points give none.
    """
    flat = points.select("x", "y").distinct().withColumn("rest", F.col("x") - F.col("y"))
    top = flat.groupBy("rest").agg(F.max("y").alias("y"))
    low = flat.groupBy("y").agg(F.max("rest").alias("rest"))
    # distinct counts are few: at most m + 1 and n - m + 1
    up = top.withColumn("seen", F.max("y").over(W.orderBy("rest").rowsBetween(W.unboundedPreceding, -1))).filter("seen is null or y > seen")
    down = low.withColumn("seen", F.max("rest").over(W.orderBy("y").rowsBetween(W.unboundedPreceding, -1))).filter("seen is null or rest > seen")
    rows = up.select((F.col("rest") + F.col("y")).alias("x"), "y").union(down.select((F.col("rest") + F.col("y")).alias("x"), "y"))
    return rows.distinct()


def hull(points: DataFrame) -> DataFrame:
    """Vertices of the convex hull of distinct points (x, y): the only places where a convex measure can be largest.

    Only the border's points are gathered: hull vertices of either diagonal side are among them.
    """

    def chain(pdf: pd.DataFrame) -> pd.DataFrame:
        pts = sorted(set(map(tuple, pdf[["x", "y"]].astype(int).to_numpy().tolist())))
        if len(pts) < 3:
            return pd.DataFrame(pts, columns=["x", "y"])

        def half(seq):
            out: list = []
            for p in seq:
                while len(out) > 1 and (out[-1][0] - out[-2][0]) * (p[1] - out[-2][1]) - (out[-1][1] - out[-2][1]) * (p[0] - out[-2][0]) <= 0:
                    out.pop()
                out.append(p)
            return out[:-1]

        return pd.DataFrame(half(pts) + half(pts[::-1]), columns=["x", "y"])

    one = border(points).withColumn("g", F.lit(0))
    return one.groupBy("g").applyInPandas(chain, "x long, y long")


def mine_border(level: DataFrame, measure: str, n: int, m: int) -> DataFrame:
    """x, y, value of the best border points of (x, y) rows."""
    value = ms.MEASURES[measure].value(n, m, F.col("x"), F.col("y"))
    return border(level).withColumn("value", value).orderBy(F.desc("value"), "x", "y")


def best_range(df: DataFrame, attribute: str, condition, measure: str = "chi2", width: float = 1.0) -> DataFrame:
    """All ranges [lo, hi] of an attribute's buckets with x, y and value, best first: n * n over buckets, not rows.

    Rows with a null attribute or condition are left out; ties are ordered by their limits; no rows give no ranges.
    """
    rows = df.select(F.floor(F.col(attribute) / width).cast("long").alias("b"), condition.cast("long").alias("c")).filter("b is not null and c is not null")
    buckets = materialize(rows.groupBy("b").agg(F.count(F.lit(1)).alias("x"), F.sum("c").alias("y")), "range-buckets")
    total = buckets.agg(F.sum("x").alias("n"), F.sum("y").alias("m")).first()
    run = buckets.withColumn("cx", F.sum("x").over(W.orderBy("b"))).withColumn("cy", F.sum("y").over(W.orderBy("b")))
    lo = run.select(F.col("b").alias("lo"), (F.col("cx") - F.col("x")).alias("px"), (F.col("cy") - F.col("y")).alias("py"))
    hi = run.select(F.col("b").alias("hi"), "cx", "cy")
    met = lo.join(F.broadcast(hi), F.col("lo") <= F.col("hi")).select("lo", "hi", (F.col("cx") - F.col("px")).alias("x"), (F.col("cy") - F.col("py")).alias("y"))
    return met.withColumn("value", ms.MEASURES[measure].value(total["n"], total["m"], F.col("x"), F.col("y"))).orderBy(F.desc("value"), "lo", "hi")


def best_region(df: DataFrame, first: str, second: str, condition, measure: str = "chi2", width1: float = 1.0, width2: float = 1.0) -> DataFrame:
    """The same for rectangles of two attributes: pairs of column ranges of the grid, with row ranges from running sums.

    Rows with a null in either attribute or the condition are left out.
    """
    rows = df.select(F.floor(F.col(first) / width1).cast("long").alias("a"), F.floor(F.col(second) / width2).cast("long").alias("b"), condition.cast("long").alias("c")).na.drop()
    grid = materialize(rows.groupBy("a", "b").agg(F.count(F.lit(1)).alias("x"), F.sum("c").alias("y")), "region-grid")
    total = grid.agg(F.sum("x").alias("n"), F.sum("y").alias("m")).first()
    ends = grid.select("a").distinct()
    spans = ends.select(F.col("a").alias("a_lo")).join(F.broadcast(ends.select(F.col("a").alias("a_hi"))), F.col("a_lo") <= F.col("a_hi"))
    strip = spans.join(F.broadcast(grid), (F.col("a") >= F.col("a_lo")) & (F.col("a") <= F.col("a_hi"))).groupBy("a_lo", "a_hi", "b").agg(F.sum("x").alias("x"), F.sum("y").alias("y"))
    w = W.partitionBy("a_lo", "a_hi").orderBy("b")
    run = strip.withColumn("cx", F.sum("x").over(w)).withColumn("cy", F.sum("y").over(w))
    lo = run.select("a_lo", "a_hi", F.col("b").alias("b_lo"), (F.col("cx") - F.col("x")).alias("px"), (F.col("cy") - F.col("y")).alias("py"))
    met = lo.join(run.select("a_lo", "a_hi", F.col("b").alias("b_hi"), "cx", "cy"), ["a_lo", "a_hi"]).filter("b_lo <= b_hi")
    out = met.select("a_lo", "a_hi", "b_lo", "b_hi", (F.col("cx") - F.col("px")).alias("x"), (F.col("cy") - F.col("py")).alias("y"))
    return out.withColumn("value", ms.MEASURES[measure].value(total["n"], total["m"], F.col("x"), F.col("y"))).orderBy(F.desc("value"), "a_lo", "a_hi", "b_lo", "b_hi")
