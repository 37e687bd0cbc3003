"""Connected components of a distributed edge table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.plans.storage import materialize


def components(edges: DataFrame, label: str = "components") -> DataFrame:
    """node, comp for every node of ``edges`` (a, b); comp is the component's smallest node.

    Each round takes the smallest label among neighbours, then the label of that label,
    so paths shrink by halves. Rounds are written tables: nothing is gathered, and a lost
    executor repeats one round's tasks only.
    """
    both = materialize(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).filter("a <> b").distinct(), f"{label}-edges")
    labels = materialize(both.select(F.col("a").alias("node")).distinct().withColumn("comp", F.col("node")), f"{label}-0")
    k = 0
    while True:
        k += 1
        near = both.join(labels, both["b"] == labels["node"]).groupBy("a").agg(F.min("comp").alias("near"))
        lower = labels.join(near, labels["node"] == near["a"]).select("node", "comp", F.least("comp", "near").alias("low"))
        target = labels.select(F.col("node").alias("low"), F.col("comp").alias("far"))
        after = materialize(lower.join(target, "low").select("node", F.col("comp").alias("was"), F.least("low", "far").alias("comp")), f"{label}-{k}")
        if after.filter("comp <> was").isEmpty():
            return after.select("node", "comp")
        labels = after.select("node", "comp")


def linked_components(
    postings: DataFrame,
    fits: Callable[[str, str], Column],
    verify: Callable[[DataFrame], DataFrame],
    screen: Callable[[DataFrame, bool], DataFrame] | None = None,
    nearer: Callable[[str, str], Column] | None = None,
    detail: DataFrame | None = None,
    fits_detail: Callable[[str, str], Column] | None = None,
    later: DataFrame | None = None,
    last: DataFrame | None = None,
    first: Callable[[str, str], Column] | None = None,
    star_rounds: int = 3,
    label: str = "links",
) -> DataFrame | None:
    """Components of the ids that share a key and pass an exact check; None without any link.

    ``postings``: key, id, central, extent and attributes; central tells how much of an id
    others have, too, and extent how long it is: in a group of near copies or of ids around
    one passage, the one with the least of its own is most central, or else shortest, and
    has most links. ``fits(x, y)``: a bound on the attributes of two
    aliased rows, true for every pair that can pass. ``verify``: (a, b) to those that pass.
    ``screen``: a cheaper bound on the pairs (a, b), before the check; told whether it is the last round. ``nearer``: what the
    pivot chosen for an id has least of; else it is the one with the most keys in common.
    ``detail``: id and further attributes, which meet the rows of the last round only, and
    ``fits_detail`` a further bound for that round. ``later`` and ``last``: postings that the
    rounds after the first and the last round are over instead. ``first``: true for pairs of the
    last round that are checked before its others, of which those that then are connected go.

    The first rounds compare every id of a key with that key's pivot alone, its most central
    id, and check one pivot for each id; later rounds pass over keys whose ids already are
    one component, and draw the pivots. The last round makes the pairs of different components that share
    a key, fit both bounds and haven't been checked, so no link between components is missed.
    """
    labels = checked = None
    for k in range(star_rounds + 1):
        if k == star_rounds and last is not None:
            postings = last
        elif k == 1 and later is not None:
            postings = later
        if labels is None:
            now = postings.withColumn("comp", F.col("id"))
        else:
            now = postings.join(labels.withColumnRenamed("node", "id"), "id", "left").withColumn("comp", F.coalesce("comp", "id"))
        attrs = [c for c in postings.columns if c not in ("key", "id")]
        # one number is the order, and plain columns are taken by it: no rows are sorted to find the pivots
        drawn = F.xxhash64("id", F.lit(k))
        least = (F.lit(1 << 20) - F.least(F.floor(F.col("central") * 512), F.lit(1 << 20))) * F.lit(1 << 42)
        order = drawn if k else least + F.least(F.col("extent").cast("long"), F.lit((1 << 17) - 1)) * F.lit(1 << 25) + drawn.bitwiseAND(F.lit((1 << 25) - 1))
        pivot = [F.min_by(c, order).alias(f"p_{c}") for c in ("id", *attrs, "comp")]
        mixed = now.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), *pivot).filter("lo <> hi")
        if k < star_rounds:
            x, y = now.alias("x"), mixed.select("key", *(F.col(f"p_{c}").alias(c) for c in ("id", *attrs, "comp"))).alias("y")
            met = x.join(y, F.col("x.key") == F.col("y.key")).filter((F.col("x.comp") != F.col("y.comp")) & fits("x", "y"))
            if nearer is not None:
                far = nearer("x", "y") * F.lit(1 << 48) + F.xxhash64("y.id").bitwiseAND(F.lit((1 << 48) - 1))
                best = met.groupBy(F.col("x.id").alias("a")).agg(F.min_by(F.col("y.id"), far).alias("b"))
            else:
                pairs = met.groupBy(F.col("x.id").alias("a"), F.col("y.id").alias("b")).agg(F.count(F.lit(1)).alias("c"))
                near = F.col("c") * F.lit(1 << 40) + F.xxhash64("b").bitwiseAND(F.lit((1 << 40) - 1))
                best = pairs.groupBy("a").agg(F.max_by("b", near).alias("b"))
        else:
            rows = now.join(mixed.select("key"), "key", "left_semi")
            if detail is not None:
                rows = rows.join(detail, "id")
            rows = materialize(rows, f"{label}-open")
            x, y = rows.alias("x"), rows.alias("y")
            apart = (F.col("x.id") < F.col("y.id")) & (F.col("x.comp") != F.col("y.comp")) & fits("x", "y")
            if fits_detail is not None:
                apart &= fits_detail("x", "y")
            ahead = [] if first is None else [first("x", "y").alias("ahead")]
            best = x.join(y, (F.col("x.key") == F.col("y.key")) & apart).select(F.col("x.id").alias("a"), F.col("y.id").alias("b"), *ahead)
        best = best.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), *(c for c in best.columns if c == "ahead")).distinct()
        if checked is not None:
            best = best.join(checked, ["a", "b"], "left_anti")
        if screen is not None:
            best = screen(best, k == star_rounds)
        best = materialize(best, f"{label}-pairs-{k}", settle=True)
        if best.isEmpty():
            continue
        checked = best.select("a", "b") if checked is None else checked.union(best.select("a", "b"))
        if "ahead" not in best.columns:
            labels = _joined(labels, verify(best), f"{label}-{k}")
            continue
        labels = _joined(labels, verify(best.filter("ahead").select("a", "b")), f"{label}-{k}")
        rest = best.filter("NOT ahead").select("a", "b")
        if labels is not None:
            side = lambda t: labels.select(F.col("node").alias(t), F.col("comp").alias(f"{t}_comp"))
            rest = rest.join(side("a"), "a", "left").join(side("b"), "b", "left").filter(~F.coalesce(F.col("a_comp") == F.col("b_comp"), F.lit(False))).select("a", "b")
        rest = materialize(rest, f"{label}-rest")
        if not rest.isEmpty():
            labels = _joined(labels, verify(rest), f"{label}-{k}-rest")
    return labels


def _joined(labels: DataFrame | None, links: DataFrame, label: str) -> DataFrame | None:
    """The components of ``labels`` (node, comp; None: of none) after new links (a, b)."""
    new = materialize(links, label)
    if new.isEmpty():
        return labels
    if labels is None:
        return components(new, f"{label}-comp")
    # between components that are known, new links are few: only these are connected anew
    old = labels.withColumnRenamed("comp", "was")
    lift = lambda side: F.coalesce(F.col(f"{side}.was"), F.col(f"l.{side}")).alias(side)
    lifted = new.alias("l").join(old.alias("a"), F.col("l.a") == F.col("a.node"), "left").join(old.alias("b"), F.col("l.b") == F.col("b.node"), "left").select(lift("a"), lift("b"))
    fresh = components(lifted, f"{label}-comp")
    moved = old.join(fresh.withColumnRenamed("node", "was"), "was", "left").select("node", F.coalesce("comp", "was").alias("comp"))
    added = fresh.join(old, "node", "left_anti")
    return materialize(moved.unionByName(added), f"{label}-labels")
