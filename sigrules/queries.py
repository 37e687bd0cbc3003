"""The registered queries: each method, variant, baseline and measure on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sigrules.baselines import collective, search, support
from sigrules.functions import bounds, sql
from sigrules.functions import measures as ms
from sigrules.operators import compare, conclusions, engine, exhaustive, variance
from sigrules.operators.baskets import Baskets, encode
from sigrules.plans import experiments
from sigrules.sources import synth, views
from sigrules.sources.tables import read_table
from sigrules.streaming import contingency

Query = Callable[[SparkSession, str], DataFrame]
TAU95 = 3.841458820694124
_found: dict[str, Query] = {}


def query(fn: Query) -> Query:
    _found[fn.__name__] = fn
    return fn


def joined(items: Column | str) -> Column:
    return F.concat_ws("|", F.array_sort(items)).alias("items")


def shown(rules: DataFrame, *more: str) -> DataFrame:
    return rules.select(joined("items"), F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y"), F.round("value", 6).alias("value"), *more)


def urgent(spark: SparkSession, sf_dir: str) -> Baskets:
    return Baskets.of(views.order_attrs(spark, sf_dir), keep=("o_orderpriority",)).with_conclusion(expr=F.col("o_orderpriority") == "1-URGENT", name="urgent")


def toxic(spark: SparkSession, sf_dir: str) -> Baskets:
    return Baskets.of(views.docs(spark, sf_dir), keep=("toxic",)).with_conclusion(expr=F.col("toxic") == 1, name="toxic")


def returned(spark: SparkSession, sf_dir: str) -> Baskets:
    return Baskets.of(views.line_attrs(spark, sf_dir), weight="w", keep=("returned",)).with_conclusion(expr=F.col("returned") == 1, name="returned")


def priced(spark: SparkSession, sf_dir: str) -> Baskets:
    return Baskets.of(views.order_attrs(spark, sf_dir), nu="nu").only(pattern="^(br|ty|seg)=")


@query
def contingency_order_priority(spark, sf_dir):
    b = urgent(spark, sf_dir)
    level = exhaustive.exhaustive(b, "chi2", 1)
    n, m, x, y = (F.col(c) for c in ("n", "m", "x", "y"))
    return level.select(joined("items"), "n", "m", "x", "y", F.round(ms.support(x, n), 6).alias("support"), F.round(ms.confidence(y, x), 6).alias("confidence"), F.round(ms.lift(n, m, x, y), 6).alias("lift"), ms.is_independent(n, m, x, y).cast("int").alias("independent"), ms.direction(n, m, x, y).alias("direction"), F.round(ms.chi_squared_cells(n, m, x, y), 6).alias("chi2"))


def _pairs(measure: str) -> Query:
    def run(spark, sf_dir):
        return shown(exhaustive.exhaustive(urgent(spark, sf_dir), measure, 2).filter(F.size("items") == 2))

    return run


for _name, _measure in (("chi2", "chi2"), ("entropy", "entropy"), ("gini", "gini"), ("gini2", "gini2"), ("phi", "phi")):
    _found[f"{_name}_pairs_order_priority"] = _pairs(_measure)


@query
def superset_bounds_order_priority(spark, sf_dir):
    level = exhaustive.exhaustive(urgent(spark, sf_dir), "chi2", 2)
    u = bounds.superset_bound("chi2", F.col("n"), F.col("m"), F.col("x"), F.col("y"))
    return level.select(joined("items"), "x", "y", F.round(u, 6).alias("bound"))


@query
def count_thresholds_equiv(spark, sf_dir):
    """Itemsets kept by the two integers; the oracle keeps them by the bound."""
    b = urgent(spark, sf_dir)
    t = b.rows.agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("c")).alias("m")).first()
    y, rest = bounds.count_thresholds("chi2", t["n"], t["m"], TAU95)
    return exhaustive.exhaustive(b, "chi2", 2).filter((F.col("y") >= y) | (F.col("x") - F.col("y") >= rest)).select(joined("items"), "x", "y")


@query
def significant_rules_order_priority(spark, sf_dir):
    return shown(engine.mine_significant(urgent(spark, sf_dir), confidence_level=0.95, k_max=2).rules)


@query
def significant_rules_line_returnflag(spark, sf_dir):
    return shown(engine.mine_significant(returned(spark, sf_dir), tau=TAU95, k_max=3).rules)


@query
def significant_rules_docs_toxic(spark, sf_dir):
    return shown(engine.mine_significant(toxic(spark, sf_dir), tau=100.0, k_max=2).rules)


@query
def significant_entropy_docs_toxic(spark, sf_dir):
    return shown(engine.mine_significant(toxic(spark, sf_dir), "entropy", tau=0.1, k_max=2).rules)


@query
def top_rule_docs_toxic(spark, sf_dir):
    return shown(engine.mine_top(toxic(spark, sf_dir), k_max=2).rules)


@query
def top10_rules_user_day(spark, sf_dir):
    b = Baskets.of(views.user_days(spark, sf_dir), keep=("purchase",)).with_conclusion(expr=F.col("purchase") == 1, name="purchase")
    return shown(engine.mine_top(b, n_best=10, k_max=2, ties="one").rules)


@query
def top_rule_warm_start(spark, sf_dir):
    return shown(engine.mine_top(toxic(spark, sf_dir), k_max=2, warm_start="greedy").rules)


@query
def top_rule_bitmap_signs(spark, sf_dir):
    b = Baskets.of(views.signs(spark, sf_dir), keep=("label",)).with_conclusion(expr=F.col("label") == 0, name="label=0")
    return shown(engine.mine_top(b, n_best=5, k_max=2, strategy="bitmap", ties="one").rules)


@query
def top_rule_trie_line(spark, sf_dir):
    return shown(engine.mine_top(returned(spark, sf_dir), n_best=3, k_max=2, strategy="trie").rules)


@query
def positive_rules_docs_toxic(spark, sf_dir):
    return shown(engine.mine_significant(toxic(spark, sf_dir), tau=60.0, k_max=1, positive_only=True).rules)


@query
def generators_line_returnflag(spark, sf_dir):
    return shown(engine.mine_significant(returned(spark, sf_dir), tau=TAU95, k_max=2, reduce="generators").rules)


@query
def all_conclusions_order_types(spark, sf_dir):
    b = Baskets.of(views.order_attrs(spark, sf_dir))
    types = ["ty=ECONOMY", "ty=STANDARD", "ty=PROMO", "ty=SMALL", "ty=MEDIUM", "ty=LARGE"]
    rules = conclusions.mine_all_conclusions(b, tau=1.0, conclusions=types)
    return rules.select("conclusion", joined("items"), "m", "x", "y", F.round("value", 6).alias("value"))


@query
def top_rules_all_conclusions(spark, sf_dir):
    b = Baskets.of(views.order_attrs(spark, sf_dir)).only(pattern="^(ty|rf|seg)=")
    rules = conclusions.mine_top_conclusions(b, n_best=5, conclusions=["ty=ECONOMY", "ty=PROMO", "rf=R"], k_max=2)
    return rules.select("conclusion", joined("items"), "m", "x", "y", F.round("value", 6).alias("value"))


@query
def multi_item_conclusion(spark, sf_dir):
    b = Baskets.of(views.order_attrs(spark, sf_dir)).with_conclusion(items=["rf=R", "rf=A"])
    return shown(engine.mine_significant(b, tau=1.0, k_max=2).rules)


@query
def variance_brand_totalprice(spark, sf_dir):
    return _variance(variance.mine_variance(priced(spark, sf_dir).only(pattern="^br="), tau=0.0001, k_max=1).rules)


@query
def variance_pairs_totalprice(spark, sf_dir):
    found = variance.mine_variance(priced(spark, sf_dir), n_best=10, k_max=2).rules
    return _variance(found.orderBy(F.desc("value")).limit(10)).drop("bound", "bound_e")


@query
def variance_bucketed_totalprice(spark, sf_dir):
    """Two-tier bounds: the same rules as with exact bounds alone."""
    found = variance.mine_variance(priced(spark, sf_dir), n_best=10, k_max=2, bound="bucketed").rules
    return _variance(found.orderBy(F.desc("value")).limit(10)).drop("bound", "bound_e")


@query
def variance_top_tokens_nchars(spark, sf_dir):
    found = variance.mine_variance(Baskets.of(views.docs_all(spark, sf_dir), nu="nu"), n_best=5, k_max=1).rules
    return _variance(found.orderBy(F.desc("value")).limit(5)).drop("bound", "bound_e")


@query
def variance_customers(spark, sf_dir):
    return _variance(variance.mine_variance(Baskets.of(views.customers(spark, sf_dir), nu="nu"), tau=0.0001, k_max=1).rules)


def _variance(rules: DataFrame) -> DataFrame:
    # five digits and the exponent: sums of doubles depend on their order
    def digits(c: str, n: int = 5) -> list[Column]:
        exponent = F.when(F.abs(c) > 0, F.floor(F.log10(F.abs(c)))).otherwise(0)
        return [F.round(F.col(c) / F.pow(F.lit(10.0), exponent), n).alias(c), exponent.cast("int").alias(f"{c}_e")]

    return rules.select(joined("items"), F.col("x").cast("long").alias("x"), *(d for c in ("mean_in", "mean_out") for d in digits(c, 3)), *(d for c in ("value", "bound") for d in digits(c)))


@query
def frequent_order_parts(spark, sf_dir):
    found = support.mine_frequent(Baskets.of(views.order_parts(spark, sf_dir)), 0.002, 2).itemsets
    return found.select(joined("items"), F.col("x").cast("long").alias("x"))


@query
def frequent_sql_order_attrs(spark, sf_dir):
    return support.mine_frequent_sql(spark, Baskets.of(views.order_attrs(spark, sf_dir)), 0.05).select(joined("items"), F.col("x").cast("long").alias("x"))


@query
def assoc_rules_order_attrs(spark, sf_dir):
    found = support.mine_frequent(Baskets.of(views.order_attrs(spark, sf_dir)), 0.05, 2)
    rules = support.derive_rules(found.itemsets, 0.4, found.n)
    return rules.select(joined("lhs").alias("lhs"), joined("rhs").alias("rhs"), F.col("x").cast("long").alias("x"), F.round("support", 6).alias("support"), F.round("confidence", 6).alias("confidence"), F.round("lift", 6).alias("lift"))


@query
def constrained_itemsets_retailprice(spark, sf_dir):
    price = read_table(spark, sf_dir, "part").select(F.concat(F.lit("p="), F.col("p_partkey").cast("string")).alias("item"), F.col("p_retailprice").alias("price"))
    found = support.mine_constrained(Baskets.of(views.order_parts(spark, sf_dir)), 0.0005, 2, item_price=price, max_price=1200.0).itemsets
    return found.select(joined("items"), F.col("x").cast("long").alias("x"))


@query
def support_then_chi(spark, sf_dir):
    return shown(support.mine_support_then_measure(urgent(spark, sf_dir), 0.02, TAU95))


@query
def support_then_chi_recall(spark, sf_dir):
    b = urgent(spark, sf_dir)
    got = compare.compare_rule_sets(support.mine_support_then_measure(b, 0.02, TAU95), engine.mine_significant(b, tau=TAU95, k_max=2).rules)
    return got.select("n_found", "n_truth", "n_common", F.round("recall", 6).alias("recall"), F.round("precision", 6).alias("precision"))


@query
def collective_pairs(spark, sf_dir):
    found = collective.mine_collective(Baskets.of(views.order_attrs(spark, sf_dir)), 1.0, 2)
    return found.select(joined("items"), F.col("x").cast("long").alias("x"), F.col("any").cast("long").alias("any_of"), F.round("strength", 6).alias("strength"))


@query
def border_line_attrs(spark, sf_dir):
    points = exhaustive.exhaustive(returned(spark, sf_dir), "chi2", 2)
    return search.border(points).select(F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y"))


@query
def hull_line_attrs(spark, sf_dir):
    return search.hull(exhaustive.exhaustive(returned(spark, sf_dir), "chi2", 2))


@query
def best_first_line_attrs(spark, sf_dir):
    return shown(search.mine_best_first(returned(spark, sf_dir), n_best=3, batch=200, k_max=2)[0])


@query
def best_quantity_range(spark, sf_dir):
    return search.best_range(read_table(spark, sf_dir, "lineitem"), "l_quantity", F.col("l_returnflag") == "R", width=5.0).select("lo", "hi", "x", "y", F.round("value", 6).alias("value"))


@query
def best_quantity_discount_region(spark, sf_dir):
    lines = read_table(spark, sf_dir, "lineitem").withColumn("d", F.round(F.col("l_discount") * 100))
    return search.best_region(lines, "l_quantity", "d", F.col("l_returnflag") == "R", width1=10.0, width2=2.0).select("a_lo", "a_hi", "b_lo", "b_hi", "x", "y", F.round("value", 6).alias("value"))


@query
def cube_itemsets_line_attrs(spark, sf_dir):
    lines = read_table(spark, sf_dir, "lineitem").withColumn("qb", F.floor(F.col("l_quantity") / 10).cast("int")).withColumn("yr", F.year("l_shipdate"))
    found = exhaustive.cube_itemsets(lines, ["l_linestatus", "qb", "yr"], F.col("l_returnflag") == "R")
    return found.select(joined("items"), "x", "y")


@query
def level_trace_docs_toxic(spark, sf_dir):
    result = engine.mine_significant(toxic(spark, sf_dir), tau=100.0, k_max=2)
    return result.trace.select("level", "q_logical", "q_counted", "p_size", F.round("min_support_q", 6).alias("min_support_q"), F.round("min_support_p", 6).alias("min_support_p"))


@query
def session_baskets_events(spark, sf_dir):
    found = contingency.session_baskets(read_table(spark, sf_dir, "events"), "6 hours")
    return found.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), joined("items"), "n_events")


@query
def tumbling_contingency_events(spark, sf_dir):
    e = read_table(spark, sf_dir, "events")
    baskets = e.select("ts", F.array(F.concat(F.lit("ev="), "event_type"), F.concat(F.lit("vb="), F.floor(F.col("value") / 50).cast("string"))).alias("items"), "event_type")
    got = contingency.stream_contingency(baskets, [["ev=purchase"], ["ev=view"], ["vb=0"]], F.col("items").isNotNull() & (F.col("event_type") == "purchase"), window="1 day")
    counts = contingency.with_measures(got)
    return counts.select(F.col("start").cast("timestamp_ntz").alias("start"), "itemset", "n", "m", "x", "y", F.round("chi2", 6).alias("chi2"))


@query
def sql_functions_order_priority(spark, sf_dir):
    sql.register(spark)
    exhaustive.exhaustive(urgent(spark, sf_dir), "chi2", 1).createOrReplaceTempView("sigrules_level")
    return spark.sql("SELECT concat_ws('|', items) AS items, round(chi2_2x2(n, m, x, y), 6) AS chi2, round(phi_coef(n, m, x, y), 6) AS phi, round(gini_gain(n, m, x, y), 6) AS gini, round(superset_bound(n, m, x, y), 6) AS bound FROM sigrules_level")


@query
def rules_conversations(spark, sf_dir):
    b = Baskets.of(views.conversations(spark, sf_dir), keep=("has_system",)).with_conclusion(expr=F.col("has_system") == 1, name="system")
    return shown(engine.mine_significant(b, tau=8.0, k_max=1).rules)


@query
def rules_pages(spark, sf_dir):
    b = Baskets.of(views.pages(spark, sf_dir), keep=("english",)).with_conclusion(expr=F.col("english") == 1, name="english")
    return shown(engine.mine_significant(b, tau=0.5, k_max=1).rules)


@query
def rules_benchmarked(spark, sf_dir):
    b = Baskets.of(views.benchmarked(spark, sf_dir), keep=("leak",)).with_conclusion(expr=F.col("leak") == 1, name="leak")
    return shown(engine.mine_significant(b, tau=30.0, k_max=1).rules)


@query
def ablation_order_priority(spark, sf_dir):
    b = urgent(spark, sf_dir).only(pattern="^(ty|rf|seg)=")
    return compare.ablation(b, tau=TAU95, k_max=2)


@query
def tightness_line_returnflag(spark, sf_dir):
    found = engine.mine_significant(returned(spark, sf_dir), tau=1.0, k_max=2).rules
    return compare.tightness(found).select(joined("items"), F.round("bound", 6).alias("bound"), F.round("best", 6).alias("best"), F.round("slack", 6).alias("slack"))


@query
def planted_top_rule(spark, sf_dir):
    return experiments.planted_run(spark, synth.SyntheticSpec()).drop("wall_ms", "seconds")


@query
def planted_doubled_weight(spark, sf_dir):
    """The planted pattern's weight doubled and nothing else: support stays low, and levels grow."""
    return experiments.planted_run(spark, synth.SyntheticSpec(n_tx=10000, planted_share=0.0), k_max=3).drop("wall_ms", "seconds")


@query
def experiment_transactions_axis(spark, sf_dir):
    return experiments.published_columns(experiments.transactions_axis(spark)[0]).drop("seconds")


@query
def experiment_items_axis(spark, sf_dir):
    return experiments.published_columns(experiments.items_axis(spark)[0]).drop("seconds")


@query
def significant_rules_replicated(spark, sf_dir):
    """Millions of transactions: every order ten times over, as rows of their own."""
    rows = synth.replicated(views.order_attrs(spark, sf_dir), 10)
    b = Baskets.of(rows, keep=("o_orderpriority",)).with_conclusion(expr=F.col("o_orderpriority") == "1-URGENT", name="urgent")
    return shown(engine.mine_significant(b, tau=10 * TAU95, k_max=2).rules)


@query
def top_rule_sample_start(spark, sf_dir):
    return shown(engine.mine_top(toxic(spark, sf_dir), k_max=2, warm_start="sample").rules)


@query
def strict_top_rule_line_returnflag(spark, sf_dir):
    """The best value alone: ties are cut off in strict mode, so which of them is shown isn't fixed."""
    found = engine.mine_top(returned(spark, sf_dir), k_max=3, strict=True).rules
    return found.agg(F.round(F.max("value"), 6).alias("value"))


@query
def all_measures_order_priority(spark, sf_dir):
    """One mined run gives chi-squared, correlation and Gini index: each is a function of the first."""
    found = engine.mine_significant(urgent(spark, sf_dir), tau=TAU95, k_max=2).rules
    n, m, x, y = (F.col(c) for c in ("n", "m", "x", "y"))
    share = m * (n - m) / F.pow(n.cast("double"), F.lit(3.0))
    return shown(found, F.round(F.sqrt(F.col("value") / n), 6).alias("phi"), F.round(F.col("value") * share, 6).alias("gini"), F.round(ms.entropy_gain(n, m, x, y), 6).alias("entropy"))


@query
def expected_cells_order_priority(spark, sf_dir):
    """Observed and expected numbers of the four cells of every item."""
    level = exhaustive.exhaustive(urgent(spark, sf_dir), "chi2", 1)
    n, m, x, y = (F.col(c).cast("double") for c in ("n", "m", "x", "y"))
    cells = {"with_c": (y, x * m / n), "without_c": (x - y, x * (n - m) / n), "absent_c": (m - y, (n - x) * m / n), "absent": (n - m - x + y, (n - x) * (n - m) / n)}
    return level.select(joined("items"), *(F.round(v, 6).alias(f"{part}_{k}") for k, pair in cells.items() for part, v in zip(("seen", "expected"), pair, strict=True)))


@query
def collective_against_bound(spark, sf_dir):
    """Pairs of an item and the conclusion that are collectively strong, against rules at 95 %: numbers found, and in common."""
    b = Baskets.of(views.order_attrs(spark, sf_dir))
    target = "ty=PROMO"
    strong = collective.mine_collective(b, 1.0, 2).filter(F.array_contains("items", target)).withColumn("items", F.array_except("items", F.array(F.lit(target))))
    rules = engine.mine_significant(b.with_conclusion(items=[target]), tau=TAU95, k_max=1).rules
    got = compare.compare_rule_sets(strong, rules)
    return got.select("n_found", "n_truth", "n_common")


@query
def border_sizes_line_attrs(spark, sf_dir):
    """Distinct points of the first two levels, and those on their border."""
    points = exhaustive.exhaustive(returned(spark, sf_dir), "chi2", 2).select("x", "y").distinct()
    return points.agg(F.count(F.lit(1)).alias("n_points")).crossJoin(search.border(points).agg(F.count(F.lit(1)).alias("n_border")))  # one row each


@query
def docs_vocabulary_traces(spark, sf_dir):
    return experiments.docs_vocabulary_axis(spark, sf_dir, (1000, None)).drop("wall_ms")


@query
def p_values_order_priority(spark, sf_dir):
    found = engine.mine_significant(urgent(spark, sf_dir), tau=TAU95, k_max=1).rules
    return found.select(joined("items"), F.round("value", 6).alias("value"), F.round("p_value", 9).alias("p_value"))


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: the best rule for toxic documents."""
    return shown(engine.mine_top(toxic(spark, sf_dir), k_max=3).rules)


def queries() -> dict[str, Query]:
    return dict(_found)


__all__ = ["encode", "entry", "queries"]
