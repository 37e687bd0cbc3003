"""Ground truth without pruning: every itemset up to a size, by combinations of each basket."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.functions import measures as ms
from sigrules.operators.baskets import Baskets


def sub_itemsets(items: Column, k_max: int) -> Column:
    """All subsets of a sorted array with 1 to k_max elements, in order; no UDF."""
    start = F.array(F.array().cast("array<string>"))
    step = lambda acc, x: F.concat(acc, F.transform(F.filter(acc, lambda s: F.size(s) < k_max), lambda s: F.concat(s, F.array(x))))
    return F.filter(F.aggregate(items, start, step), lambda s: F.size(s) > 0)


def exhaustive(baskets: Baskets, measure: str = "chi2", k_max: int = 2) -> DataFrame:
    """items, n, m, x, y, value of every itemset that occurs; an empty table has none."""
    total = baskets.rows.agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("c")).alias("m")).first()
    n, m = total["n"] or 0, total["m"] or 0
    sets = baskets.rows.select("w", "c", F.explode(sub_itemsets(F.array_sort("items"), k_max)).alias("items"))
    counted = sets.groupBy("items").agg(F.sum("w").alias("x"), F.sum(F.col("w") * F.col("c")).alias("y"))
    return counted.select("items", F.lit(n).cast("long").alias("n"), F.lit(m).cast("long").alias("m"), "x", "y", ms.MEASURES[measure].value(n, m, F.col("x"), F.col("y")).alias("value"))


def cube_itemsets(df: DataFrame, columns: list[str], condition: Column, weight: Column | None = None) -> DataFrame:
    """The same for attribute tuples, by the cube over all attributes: x, y of every set of column=value items."""
    weight = F.lit(1).cast("long") if weight is None else weight
    cubed = df.withColumn("c_", condition.cast("int")).withColumn("w_", weight).cube(*columns).agg(F.sum("w_").alias("x"), F.sum(F.col("w_") * F.col("c_")).alias("y"), F.grouping_id().alias("gid"))
    size = len(columns)
    items = F.array_compact(F.array(*(F.when(F.shiftright("gid", size - 1 - k).bitwiseAND(F.lit(1)) == 0, F.concat(F.lit(f"{c}="), F.col(c).cast("string"))) for k, c in enumerate(columns))))
    return cubed.select(F.array_sort(items).alias("items"), "x", "y").filter(F.size("items") > 0)
