"""The measures as SQL functions; they are inlined, so whole-stage code generation stays."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

_DIFF = "CAST(CAST(n AS DECIMAL(19,0)) * CAST(y AS DECIMAL(19,0)) - CAST(m AS DECIMAL(19,0)) * CAST(x AS DECIMAL(19,0)) AS DOUBLE)"
_ARGS = "n BIGINT, m BIGINT, x BIGINT, y BIGINT"
_ENT = "CASE WHEN {p} <= 0 OR {p} >= 1 THEN 0D ELSE -({p}) * ln({p}) - (1 - {p}) * ln(1 - {p}) END"


def _definitions() -> dict[str, tuple[str, str]]:
    e = lambda p: _ENT.replace("{p}", f"({p})")
    inner = "x > 0 AND x < n"
    return {
        "chi2_2x2": (_ARGS, f"CASE WHEN {inner} THEN n * {_DIFF} * {_DIFF} / (CAST(x AS DOUBLE) * (n - x) * m * (n - m)) ELSE 0D END"),
        "phi_coef": (_ARGS, f"CASE WHEN {inner} THEN {_DIFF} / sqrt(CAST(x AS DOUBLE) * (n - x) * m * (n - m)) ELSE 0D END"),
        "gini_gain": (_ARGS, f"CASE WHEN {inner} THEN {_DIFF} * {_DIFF} / (CAST(n AS DOUBLE) * n * x * (n - x)) ELSE 0D END"),
        "entropy_gain": (_ARGS, f"CASE WHEN {inner} THEN {e('m / n')} - x / n * {e('y / x')} - (n - x) / n * {e('(m - y) / (n - x)')} ELSE 0D END"),
        "interclass_var": ("n BIGINT, total DOUBLE, x BIGINT, y DOUBLE", f"CASE WHEN {inner} THEN (n * y - total * x) * (n * y - total * x) / (CAST(n AS DOUBLE) * x * (n - x)) ELSE 0D END"),
        "superset_bound": (_ARGS, "greatest(chi2_2x2(n, m, y, y), chi2_2x2(n, m, x - y, 0))"),
    }


def register(spark: SparkSession) -> list[str]:
    """Create the temporary functions; returns their names."""
    for name, (args, body) in _definitions().items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")
    return list(_definitions())


def publish(spark: SparkSession, rules: DataFrame, trace: DataFrame, prefix: str = "") -> list[str]:
    """A mining result as temporary views, ``rules`` and ``level_trace`` with the prefix; returns their names."""
    names = [f"{prefix}rules", f"{prefix}level_trace"]
    for name, table in zip(names, (rules, trace), strict=True):
        table.createOrReplaceTempView(name)
    return names


@udtf(returnType="itemset array<string>, k int")
class ItemSubsets:
    """item_subsets(items, k_max): every subset of a basket with one to k_max items, for use in SQL; null or empty baskets give none."""

    def eval(self, items, k_max):
        own = sorted({i for i in items or () if i is not None})
        for k in range(1, min(k_max, len(own)) + 1):
            for found in combinations(own, k):
                yield list(found), k


def register_udtfs(spark: SparkSession) -> list[str]:
    spark.udtf.register("item_subsets", ItemSubsets)
    return ["item_subsets"]
