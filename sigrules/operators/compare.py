"""Accuracy and cost: rule sets against each other, pruning power, scaling."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sigrules.operators import engine
from sigrules.operators.baskets import Baskets, encode


def compare_rule_sets(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: n_found, n_truth, n_common, recall, precision over the itemsets."""
    key = lambda d: d.select(F.array_sort("items").alias("items")).distinct()
    a, b = key(found).withColumn("f", F.lit(1)), key(truth).withColumn("t", F.lit(1))
    both = a.join(b, "items", "full").agg(F.count("f").alias("n_found"), F.count("t").alias("n_truth"), F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("n_common"))
    return both.select("*", F.try_divide("n_common", "n_truth").alias("recall"), F.try_divide("n_common", "n_found").alias("precision"))


def pruning_power(trace: DataFrame) -> DataFrame:
    return trace.select("level", "q_logical", "p_size", (1 - F.try_divide("p_size", "q_logical")).alias("pruned"))


def tightness(level_rules: DataFrame) -> DataFrame:
    """items, bound, best (the largest value among its supersets in the result), slack."""
    a, b = level_rules.select("items", "bound").alias("a"), level_rules.select(F.col("items").alias("super"), "value").alias("b")
    grown = b.withColumn("sub", F.explode(F.transform(F.sequence(F.lit(1), F.size("super")), lambda k: F.array_sort(F.array_except("super", F.array(F.element_at("super", k)))))))
    met = a.join(grown, F.array_sort("items") == F.col("sub"))
    return met.groupBy("items", "bound").agg(F.max("value").alias("best")).withColumn("slack", F.col("bound") - F.col("best"))


def fit_linearity(points: list[tuple[float, float]]) -> dict[str, float]:
    """Of (size, seconds): R squared of the straight line and the slope on log scales."""
    def fit(xs: list[float], ys: list[float]) -> tuple[float, float]:
        n = len(xs)
        mx, my = sum(xs) / n, sum(ys) / n
        sxx = sum((x - mx) ** 2 for x in xs)
        sxy = sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True))
        syy = sum((y - my) ** 2 for y in ys)
        return (sxy / sxx if sxx else 0.0), (sxy * sxy / (sxx * syy) if sxx and syy else 1.0)

    xs, ys = [float(p[0]) for p in points], [float(p[1]) for p in points]
    _, r2 = fit(xs, ys)
    slope, _ = fit([math.log(x) for x in xs], [math.log(max(y, 1e-9)) for y in ys])
    return {"r_squared": r2, "log_slope": slope}


def cost(spark: SparkSession, run: Callable[[], object]) -> dict[str, int]:
    """Jobs, stages, tasks, rows read and bytes shuffled of ``run``, from Spark's own records."""
    sc, group = spark.sparkContext, f"cost-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "measured run")
    try:
        run()
    finally:
        sc.setJobGroup("", "")
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    tracker = sc.statusTracker()
    jobs = list(tracker.getJobIdsForGroup(group))
    store = sc._jsc.sc().statusStore()
    out = {"jobs": len(jobs), "stages": 0, "tasks": 0, "rows_read": 0, "shuffle_bytes": 0}
    for stage in sorted({s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}):
        found = store.lastStageAttempt(stage)
        if found.status().toString() == "COMPLETE":
            for name, value in (("stages", 1), ("tasks", found.numTasks()), ("rows_read", found.inputRecords()), ("shuffle_bytes", found.shuffleWriteBytes())):
                out[name] += value
    return out


def ablation(baskets: Baskets, measure: str = "chi2", tau: float = 3.841458820694124, k_max: int = 2, min_support: float = 0.01) -> DataFrame:
    """Candidates counted per variant and level: bound on, bound off, one term only, top-1, warm top-1, support threshold."""
    enc = encode(baskets)
    runs = {
        "bound": engine.mine_significant(enc, measure, tau, k_max=k_max),
        "none": engine.mine_significant(enc, measure, tau, k_max=k_max, prune="none"),
        "one_term": engine.mine_significant(enc, measure, tau, k_max=k_max, positive_only=True),
        "top1": engine.mine_top(enc, measure, 1, k_max=k_max),
        "top1_warm": engine.mine_top(enc, measure, 1, k_max=k_max, warm_start="greedy"),
    }
    out = None
    for name, run in runs.items():
        part = run.trace.select(F.lit(name).alias("variant"), "level", "q_logical", "q_counted", "p_size")
        out = part if out is None else out.unionByName(part)
    from sigrules.baselines.support import mine_frequent

    trace = mine_frequent(baskets, min_support, k_max).trace
    return out.unionByName(trace.select(F.lit("support").alias("variant"), "level", "q_logical", "q_counted", "p_size"))
