"""Transactions with a fixed conclusion, in the encodings that counting works on."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.functions.measures import ConclusionDegenerateError
from sigrules.plans.storage import materialize


@dataclass(frozen=True)
class Baskets:
    """tid, items (a set of strings), c (0/1), w (multiplicity) and, where given, nu."""

    rows: DataFrame
    conclusion: str = ""

    @classmethod
    def of(cls, df: DataFrame, tid: str = "tid", items: str = "items", weight: str | None = None, nu: str | None = None, keep: tuple[str, ...] = ()) -> Baskets:
        cols = [F.col(tid).alias("tid"), F.array_distinct(F.array_compact(F.col(items))).alias("items"), (F.col(weight) if weight else F.lit(1)).cast("long").alias("w")]
        if nu:
            cols.append(F.col(nu).cast("double").alias("nu"))
        return cls(df.select(*cols, *keep))

    def with_conclusion(self, items: list[str] | None = None, expr: Column | None = None, name: str | None = None) -> Baskets:
        """Fix C as an itemset or a condition. A null condition leaves the transaction out; items of C are no assumptions."""
        if items is not None:
            every = F.forall(F.array(*map(F.lit, items)), lambda i: F.array_contains("items", i))
            rows = self.rows.withColumn("c", every.cast("int")).withColumn("items", F.array_except("items", F.array(*map(F.lit, items))))
            return replace(self, rows=rows, conclusion=name or "&".join(items))
        rows = self.rows.withColumn("c", expr.cast("int")).filter("c is not null")
        return replace(self, rows=rows, conclusion=name or "C")

    def only(self, include: list[str] | None = None, exclude: list[str] | None = None, pattern: str | None = None) -> Baskets:
        """Restrict the items; transactions stay, and so does n."""
        rows = self.rows
        if include is not None:
            rows = rows.withColumn("items", F.array_intersect("items", F.array(*map(F.lit, include))))
        if exclude is not None:
            rows = rows.withColumn("items", F.array_except("items", F.array(*map(F.lit, exclude))))
        if pattern is not None:
            rows = rows.withColumn("items", F.filter("items", lambda i: i.rlike(pattern)))
        return replace(self, rows=rows)

    def numbered(self) -> DataFrame:
        """The rows, each with a tid of its own: the given ones may repeat, be null or be no numbers.

        Numbers run on within a partition, so bitmaps stay dense. They hold for one run of
        the plan only, hence the result has to be written before it is used twice.
        """
        return self.rows.withColumn("tid", F.monotonically_increasing_id())

    def collapsed(self) -> Baskets:
        """Equal baskets as one row with their number: the condensed form of a sparse table."""
        rows = self.rows.withColumn("items", F.array_sort("items")).groupBy("items", "c").agg(F.sum("w").alias("w"))
        return replace(self, rows=rows.select(F.xxhash64("items", "c").alias("tid"), "items", "c", "w"))


@dataclass(frozen=True)
class Encoded:
    """The long form with items as 64-bit ids, their names, and the two constants of the conclusion."""

    long: DataFrame  # tid, sid, w, c
    names: DataFrame  # sid, item
    n: int
    m: int
    conclusion: str

    def share(self, count: int) -> float:
        return count / self.n if self.n else 0.0


def encode(baskets: Baskets, check: bool = True) -> Encoded:
    """Scan once: constants from the rows (also those without items), items as hashes of their names.

    Every row is a transaction of its own, also where tids repeat or are null; null items
    and repeated ones within a row are no items, an empty or null basket counts in n alone.

    Ids need no global order and so no single task; that no two names share an id is checked.
    """
    total = baskets.rows.agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("c")).alias("m")).first()
    n, m = total["n"] or 0, total["m"] or 0
    if check and (m == 0 or m == n):
        raise ConclusionDegenerateError(f"{m} of {n} transactions hold {baskets.conclusion or 'the conclusion'}")
    flat = baskets.numbered().select("tid", "w", "c", F.explode("items").alias("item"))
    long = materialize(flat.select("tid", F.xxhash64("item").alias("sid"), "w", "c", "item"), "baskets")
    names = materialize(long.select("sid", "item").distinct(), "items")
    if names.groupBy("sid").count().filter("count > 1").take(1):
        raise ValueError("two item names share an id")
    return Encoded(long.select("tid", "sid", "w", "c"), names, n, m, baskets.conclusion)


def named(itemsets: DataFrame, names: DataFrame) -> DataFrame:
    """``itemsets`` with ids (array) replaced by items, in the order of their names."""
    keyed = itemsets.withColumn("key_", F.xxhash64("ids"))
    flat = keyed.select("key_", F.explode("ids").alias("sid")).distinct().join(names, "sid")
    return keyed.join(flat.groupBy("key_").agg(F.array_sort(F.collect_list("item")).alias("items")), "key_").drop("key_", "ids")
