"""Levels of the itemset lattice: candidates from the level before, and the promise filter."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def next_candidates(kept: DataFrame) -> DataFrame:
    """(left, right, sid, ids) of all itemsets of the next size whose every subset of this size is in ``kept``.

    ``kept`` has sid and sorted ids. Two itemsets that agree on all but their last id meet in an
    equi-join; the remaining subsets are looked up by their hash, and then by their ids.
    """
    a = kept.select(F.col("sid").alias("left"), "ids", F.slice("ids", 1, F.size("ids") - 1).alias("prefix"), F.element_at("ids", -1).alias("last"))
    b = kept.select(F.col("sid").alias("right"), F.slice("ids", 1, F.size("ids") - 1).alias("prefix"), F.element_at("ids", -1).alias("other"))
    joined = a.join(b, "prefix").filter("last < other").select("left", "right", F.concat("ids", F.array("other")).alias("ids"))
    made = joined.withColumn("sid", F.xxhash64("ids"))
    size = F.size("ids")
    dropped = F.transform(F.sequence(F.lit(1), size - 2), lambda k: F.concat(F.slice("ids", F.lit(1), k - 1), F.slice("ids", k + 1, size)))
    checks = made.filter(size > 2).select("sid", F.explode(dropped).alias("sub"))
    known = kept.select(F.col("ids").alias("sub"))
    missing = checks.join(known, "sub", "left_anti").select("sid").distinct()
    return made.join(missing, "sid", "left_anti")


def promising(thresholds: tuple[int, int], positive_only: bool = False) -> Column:
    """The bound reaches the cutoff, as two integer comparisons."""
    need_y, need_rest = thresholds
    by_y = F.col("y") >= F.lit(need_y)
    return by_y if positive_only else by_y | (F.col("x") - F.col("y") >= F.lit(need_rest))


def thresholds(least: tuple[int, int], positive_only: bool = False) -> tuple[int, int | None]:
    """The same two comparisons as numbers; None for one that isn't made."""
    return (least[0], None) if positive_only else least


def minimal_generators(level: DataFrame, below: DataFrame) -> DataFrame:
    """Without itemsets that have a subset one smaller with the same counts."""
    size = F.size("ids")
    subs = level.select("sid", "x", "y", F.explode(F.transform(F.sequence(F.lit(1), size), lambda k: F.concat(F.slice("ids", F.lit(1), k - 1), F.slice("ids", k + 1, size)))).alias("sub"))
    same = subs.join(below.select(F.col("ids").alias("sub"), "x", "y"), ["sub", "x", "y"], "left_semi").select("sid").distinct()
    return level.join(same, "sid", "left_anti")
