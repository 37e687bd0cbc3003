"""Level-wise mining of significant rules with bound pruning.

The driver loops over levels; each level is one counting scan, one filter by two integers
and one aggregate for the trace. Levels are written tables, so lineage stays flat and a
lost executor costs one level's tasks. Only constants come back to the driver: the level's
sizes and its n best values.
"""

from __future__ import annotations

import heapq
import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules import schemas
from sigrules.functions import bounds
from sigrules.functions import measures as ms
from sigrules.operators import counting, lattice
from sigrules.operators.baskets import Baskets, Encoded, encode, named
from sigrules.plans.planner import choose
from sigrules.plans.storage import materialize

K_MAX = 4


@dataclass
class TauState:
    """The cutoff: fixed, or the n-th best value so far."""

    tau: float
    n_best: int | None = None
    best: list[float] = field(default_factory=list)

    def offer(self, values: list[float]) -> None:
        if self.n_best is None:
            return
        for v in values:
            heapq.heappush(self.best, v)
            if len(self.best) > self.n_best:
                heapq.heappop(self.best)
        if len(self.best) == self.n_best:
            self.tau = max(self.tau, self.best[0])


@dataclass
class MiningResult:
    rules: DataFrame
    trace: DataFrame
    tau: float
    #: the search stopped at k_max with itemsets left whose supersets might count
    frontier_open: bool
    n: int
    m: int


def _block_level(enc: Encoded, kept: DataFrame, n_items: int, need: tuple[int, int | None], value: Column, tau: float | None) -> tuple[DataFrame, dict]:
    """Pairs that reach ``need``, of which only rules at ``tau`` are written where it is given, and the totals of all pairs."""
    numbered, sizes = counting.numbered_items(kept.select("sid"), n_items)
    counted = counting.pairs_by_blocks(enc.long, numbered, sizes, enc.n, need).withColumn("value", value)
    if tau is not None:
        counted = counted.filter(F.col("a").isNull() | ((F.col("value") >= tau * (1 - bounds.GUARD)) & (F.col("value") > 0)))
    found = materialize(counting.with_ids(counted, numbered, n_items).withColumn("sid", F.xxhash64("ids")), "level-2", settle=True)
    row = found.filter("a is null").agg(F.sum("q").alias("q"), F.min("yq").alias("yq"), F.sum("p").alias("p"), F.min("yp").alias("yp")).first()
    stats = {"q_counted": row["q"] or 0, "p_size": row["p"] or 0, "min_support_q": enc.share(row["yq"] or 0), "min_support_p": enc.share(row["yp"] or 0)}
    return found.filter("a is not null").select("sid", "ids", "x", "y", "value"), stats


def _level_stats(level: DataFrame, keep, enc: Encoded) -> dict:
    row = level.agg(
        F.count(F.lit(1)).alias("q"), F.count_if(keep).alias("p"), F.min("y").alias("yq"), F.min(F.when(keep, F.col("y"))).alias("yp")
    ).first()
    return {"q_counted": row["q"], "p_size": row["p"], "min_support_q": enc.share(row["yq"] or 0), "min_support_p": enc.share(row["yp"] or 0)}


def mine(
    enc: Encoded,
    measure: str,
    state: TauState,
    k_max: int | None = K_MAX,
    strategy: str = "auto",
    prune: str = "bound",
    positive_only: bool = False,
    reduce: str = "none",
    strict: bool = False,
) -> MiningResult:
    """The loop behind all bound-pruned searches; ``prune='none'`` counts everything up to k_max.

    ``strict`` drops itemsets whose bound only equals a risen cutoff: the optimum stays, tied supersets don't.
    """
    spark = enc.long.sparkSession
    value = lambda: ms.MEASURES[measure].value(enc.n, enc.m, F.col("x"), F.col("y"))
    levels: list[DataFrame] = []
    trace: list[tuple] = []
    occ, kept, candidates, maps = enc.long, None, None, None
    k, n_candidates, open_end = 0, 0, False
    while k_max is None or k < k_max:
        k += 1
        began, before = time.time(), state.tau
        used = "scan"
        if k == 1:
            counted = counting.level_one(enc.long)
        else:
            used = choose(k, n_candidates, strategy)
            if used == "blocks" and enc.n >= counting.EXACT:
                used = "occurrence"
            if used == "bitmap":
                if maps is None:
                    maps = materialize(counting.bitmaps(occ if k == 2 else enc.long), "bitmaps")
                    weights = materialize(counting.planes(enc.long), "weight-planes")
                counted = counting.by_bitmap(maps, weights, candidates, n_candidates)
            elif used == "trie":
                counted = counting.by_trie(enc.long, candidates, n_candidates)
            elif used == "blocks":
                counted = None
            elif k == 2:
                counted = (counting.pairs_by_combination if used == "combinations" else counting.pairs_by_join)(occ)
            else:
                counted = counting.by_occurrence(occ, candidates, n_candidates)
            counted = None if counted is None else counted.withColumn("sid", F.xxhash64("ids"))
        totals = None
        if counted is None:
            # supersets of what doesn't reach the cutoff of now aren't looked at; whether a generator's subsets have its counts is asked of all
            every = prune == "none" or (reduce == "generators" and k != k_max)
            need = (0, 0) if every else lattice.thresholds(bounds.count_thresholds(measure, enc.n, enc.m, state.tau), positive_only)
            alone = k == k_max and state.n_best is None
            level, totals = _block_level(enc, kept, stats["p_size"], need, value(), state.tau if alone else None)
        else:
            level = materialize(counted.filter("x > 0").select("sid", "ids", "x", "y", value().alias("value")), f"level-{k}")
        if state.n_best is not None:
            shown = level.filter(ms.cross_difference(enc.n, enc.m, F.col("x"), F.col("y")) > 0) if positive_only else level
            state.offer([r["value"] for r in shown.filter("value > 0").orderBy(F.desc("value")).limit(state.n_best).select("value").collect()])
        if prune == "none":
            keep = F.lit(True)
        else:
            tau = state.tau * (1 + 1e-9) if strict and state.n_best is not None and k > 1 else state.tau
            keep = lattice.promising(bounds.count_thresholds(measure, enc.n, enc.m, tau), positive_only)
        if totals is None:
            stats = _level_stats(level, keep, enc)
        elif alone:
            stats = totals
        else:
            stats = _level_stats(level, keep, enc) | {c: totals[c] for c in ("q_counted", "min_support_q")}
        kept = level.filter(keep)
        levels.append(level)
        if reduce == "generators" and k > 1:
            kept = lattice.minimal_generators(kept, levels[-2])
        logical = stats["q_counted"] if k == 1 else n_candidates
        if k == 1:
            first = (kept.select("sid"), stats["p_size"])
        trace.append((k, logical, stats["q_counted"], stats["p_size"], float(before), float(state.tau), stats["min_support_q"], stats["min_support_p"], used, int(1000 * (time.time() - began))))
        if not stats["p_size"]:
            break
        if k == k_max:
            open_end = True
            break
        # where the kept itemsets stand: the next level looks at nothing else
        if k == 1:
            occ = enc.long.join(counting.small(kept.select("sid"), stats["p_size"]), "sid")
            if k_max != 2 or choose(2, 0, strategy) != "blocks":
                occ = materialize(occ, f"occurrences-{k}")
            n_candidates = stats["p_size"] * (stats["p_size"] - 1) // 2
            candidates = lattice.next_candidates(kept) if strategy in ("bitmap", "trie") else None
            if candidates is not None:
                candidates = materialize(candidates, "candidates-2")
        else:
            parents = kept.select("sid", "ids")
            if used not in ("bitmap", "trie"):
                links = _links(parents) if k == 2 else candidates.join(parents.select("sid"), "sid", "left_semi").select("left", "right", "sid")
                occ = materialize(counting.occurrences(occ, links, stats["p_size"]), f"occurrences-{k}")
            candidates = materialize(lattice.next_candidates(parents), f"candidates-{k + 1}")
            n_candidates = candidates.count()
            if not n_candidates:
                trace.append((k + 1, 0, 0, 0, float(state.tau), float(state.tau), 0.0, 0.0, "none", 0))
                break
    rules = _rules(enc, levels, measure, state, positive_only, reduce, first)
    return MiningResult(rules, spark.createDataFrame(trace, schemas.LEVEL_TRACE), state.tau, open_end, enc.n, enc.m)


def _links(parents: DataFrame) -> DataFrame:
    """Pairs as (left, right, sid): an item's sid is its id."""
    return parents.select(F.element_at("ids", 1).alias("left"), F.element_at("ids", 2).alias("right"), "sid")


def _rules(enc: Encoded, levels: list[DataFrame], measure: str, state: TauState, positive_only: bool, reduce: str, first: tuple[DataFrame, int]) -> DataFrame:
    """The levels' rules. ``first``: the items that the first level kept, and their number; itemsets of more hold no others."""
    out = None
    items, n_items = first
    kept = materialize(enc.names.join(counting.small(items, n_items), "sid", "left_semi"), "items-kept") if len(levels) > 1 else None
    for k, level in enumerate(levels):
        good = level.filter(F.col("value") >= state.tau * (1 - bounds.GUARD)).filter("value > 0")
        if positive_only:
            good = good.filter(ms.cross_difference(enc.n, enc.m, F.col("x"), F.col("y")) > 0)
        if reduce == "generators" and k:
            good = lattice.minimal_generators(good, levels[k - 1])
        good = good.select("ids", "x", "y", "value")
        shown = named_by_place(good, kept, n_items, k + 1) if k else named(good, enc.names)
        shown = shown.select("items", "x", "y", "value")
        out = shown if out is None else out.unionByName(shown)
    return as_rules(out, enc, measure)


def named_by_place(itemsets: DataFrame, names: DataFrame, n_names: int, size: int) -> DataFrame:
    """``named`` for itemsets of one size: a lookup for each place, so itemsets stay where they are while names are few."""
    for k in range(size):
        of = names.select(F.col("sid").alias("at_"), F.col("item").alias(f"item{k}_"))
        itemsets = itemsets.join(counting.small(of, n_names), F.element_at("ids", k + 1) == F.col("at_")).drop("at_")
    return itemsets.withColumn("items", F.array_sort(F.array(*(f"item{k}_" for k in range(size))))).drop("ids", *(f"item{k}_" for k in range(size)))


def as_rules(level: DataFrame, enc: Encoded, measure: str) -> DataFrame:
    """(ids or items, x, y, value) as rules with all their numbers."""
    n, m = enc.n, enc.m
    x, y = F.col("x"), F.col("y")
    full = (level if "items" in level.columns else named(level, enc.names)).select(
        F.lit(enc.conclusion).alias("conclusion"),
        "items",
        F.size("items").alias("k"),
        F.lit(n).cast("long").alias("n"),
        F.lit(m).cast("long").alias("m"),
        "x",
        "y",
        ms.rule_support(y, n).alias("support"),
        ms.confidence(y, x).alias("confidence"),
        ms.lift(n, m, x, y).alias("lift"),
        F.lit(measure).alias("measure"),
        "value",
        bounds.superset_bound(measure, n, m, x, y).alias("bound"),
        ms.direction(n, m, x, y).alias("direction"),
    )
    return full.withColumn("p_value", ms.p_value(ms.chi_squared(F.col("n"), F.col("m"), x, y)))


def _ready(baskets: Baskets | Encoded) -> Encoded:
    return baskets if isinstance(baskets, Encoded) else encode(baskets)


def mine_significant(baskets: Baskets | Encoded, measure: str = "chi2", tau: float | None = None, confidence_level: float | None = None, k_max: int | None = K_MAX, **options) -> MiningResult:
    """All rules whose measure reaches the cutoff, given itself or as a confidence level of chi-squared.

    The cutoff is inclusive. Transactions with a null condition are left out, null items are
    none; a table in which all or no transactions hold the conclusion (an empty one, too)
    raises ConclusionDegenerateError. Rules with value 0 are never given out.
    """
    if (tau is None) == (confidence_level is None):
        raise ValueError("give tau or confidence_level")
    if tau is None:
        tau = ms.cutoff_for_confidence(confidence_level)
    return mine(_ready(baskets), measure, TauState(tau), k_max, **options)


def mine_top(baskets: Baskets | Encoded, measure: str = "chi2", n_best: int = 1, k_max: int | None = K_MAX, warm_start: str = "none", ties: str = "all", **options) -> MiningResult:
    """The n best rules: the cutoff rises to the n-th best value so far. ``ties``: all, shortest or one.

    Fewer than n rules give all there are; nulls and empty tables as in ``mine_significant``.
    """
    enc = _ready(baskets)
    state = TauState(0.0, n_best)
    if warm_start not in ("none", "greedy", "sample"):
        raise ValueError(f"unknown warm start {warm_start}")
    if warm_start == "greedy":
        state.tau = greedy_value(enc, measure, n_best)
    if warm_start == "sample":
        state.tau = sampled_value(enc, measure, n_best)
    result = mine(enc, measure, state, k_max, **options)
    order = (F.desc("value"), F.asc("k"), F.asc(F.concat_ws("|", "items")))
    if ties == "one":
        result.rules = result.rules.orderBy(*order).limit(n_best)
    elif ties == "shortest":
        best = result.rules.groupBy("x", "y").agg(F.min("k").alias("k"))
        result.rules = result.rules.join(best, ["x", "y", "k"], "left_semi")
    return result


def greedy_value(enc: Encoded, measure: str, n_best: int = 1, width: int = 30) -> float:
    """A cutoff that some itemsets are known to reach: the n-th best over the best items and their pairs.

    It is exact, so the search below stays exact; it only starts higher.
    """
    value = ms.MEASURES[measure].value(enc.n, enc.m, F.col("x"), F.col("y"))
    singles = materialize(counting.level_one(enc.long).withColumn("value", value), "greedy")
    top = singles.orderBy(F.desc("value"), "sid").limit(width).select("sid")
    pairs = counting.pairs_by_join(enc.long.join(F.broadcast(top), "sid")).withColumn("value", value)
    found = singles.select("value").union(pairs.select("value")).orderBy(F.desc("value")).limit(n_best).collect()
    return found[-1]["value"] if len(found) == n_best else 0.0


def sampled_value(enc: Encoded, measure: str, n_best: int = 1, share: int = 10, width: int = 30) -> float:
    """The same from a sample: every ``share``-th transaction proposes items, all transactions value them and their pairs."""
    part = enc.long.filter(F.pmod(F.xxhash64("tid"), F.lit(share)) == 0)
    total = part.select("tid", "w", "c").distinct().agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("c")).alias("m")).first()
    n, m = total["n"] or 0, total["m"] or 0
    if not 0 < m < n:
        return 0.0
    guess = ms.MEASURES[measure].value(n, m, F.col("x"), F.col("y"))
    top = materialize(counting.level_one(part).orderBy(F.desc(guess), "sid").limit(width).select("sid"), "sampled")
    own = materialize(enc.long.join(F.broadcast(top), "sid"), "sampled-baskets")
    value = ms.MEASURES[measure].value(enc.n, enc.m, F.col("x"), F.col("y"))
    found = counting.level_one(own).select("x", "y").union(counting.pairs_by_join(own).select("x", "y")).select(value.alias("value")).orderBy(F.desc("value")).limit(n_best).collect()
    return found[-1]["value"] if len(found) == n_best else 0.0


def count_candidates(baskets: Baskets | Encoded, candidates: DataFrame, strategy: str = "auto") -> DataFrame:
    """items, x, y of given itemsets (``items`` arrays of names)."""
    enc = _ready(baskets)
    flat = candidates.withColumn("no_", F.xxhash64("items")).select("no_", "items", F.explode("items").alias("item"), F.size("items").alias("k"))
    met = flat.join(enc.names, "item").join(enc.long, "sid").groupBy("no_", "items", "k", "tid", "w", "c").agg(F.count(F.lit(1)).alias("have")).filter("have = k")
    return met.groupBy("items").agg(*counting.sums())
