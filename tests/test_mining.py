import itertools
import random

import pytest
from pyspark.sql import functions as F

from sigrules.baselines import collective, search, support
from sigrules.functions import bounds, sql
from sigrules.functions.measures import ConclusionDegenerateError
from sigrules.operators import compare, conclusions, counting, engine, exhaustive, variance
from sigrules.operators.baskets import Baskets, encode
from sigrules.plans import experiments
from sigrules.sources import synth, tables, views
from sigrules.streaming import contingency


@pytest.fixture(scope="module")
def example(spark):
    return encode(Baskets.of(views.example8(spark)).with_conclusion(items=["d"]))


@pytest.fixture(scope="module")
def lines(spark, sf):
    return Baskets.of(views.line_attrs(spark, sf), weight="w", keep=("returned",)).with_conclusion(expr=F.col("returned") == 1, name="returned")


def found(rules):
    return {"".join(r["items"]): (r["x"], r["y"], round(r["value"], 4)) for r in rules.collect()}


def test_golden_example(spark):
    b = Baskets.of(views.example8(spark)).with_conclusion(items=["d"])
    chi, ent, gini = (found(exhaustive.exhaustive(b, m, 4)) for m in ("chi2", "entropy", "gini"))
    assert len(chi) == 15
    assert chi["ab"] == chi["abe"] == (2, 2, 2.6667) and chi["abc"] == chi["abce"] == (1, 1, 1.1429)
    assert chi["e"] == (8, 4, 0.0) and chi["a"] == (4, 2, 0.0) and chi["ac"] == (2, 1, 0.0)
    assert ent["ab"][2] == 0.2158 and ent["abc"][2] == 0.0956 and gini["ab"][2] == 0.0833 and gini["abc"][2] == 0.0357
    with pytest.raises(ConclusionDegenerateError):
        encode(Baskets.of(views.example8(spark)).with_conclusion(items=["e"]))


@pytest.mark.parametrize("strategy", ["auto", "occurrence", "bitmap", "trie"])
def test_best_rule_and_trace(example, strategy):
    r = engine.mine_top(example, k_max=None, strategy=strategy)
    assert set(found(r.rules)) == {"ab", "abe"} and not r.frontier_open
    assert [(t.q_logical, t.p_size) for t in r.trace.collect()][:3] == [(4, 4), (6, 4), (1, 1)]
    assert [round(t.tau_after, 4) for t in r.trace.collect()][:2] == [0.0, 2.6667]


def test_enumeration_and_top_n(example):
    assert set(found(engine.mine_significant(example, tau=2.0, k_max=None).rules)) == {"ab", "abe"}
    assert not found(engine.mine_significant(example, confidence_level=0.95, k_max=None).rules)
    top = engine.mine_top(example, n_best=3, k_max=None)
    assert set(found(top.rules)) == {"ab", "abe", "abc", "abce"} and top.tau == pytest.approx(8 / 7)
    assert set(found(engine.mine_top(example, k_max=None, ties="shortest").rules)) == {"ab"}
    assert engine.mine_top(example, n_best=99, k_max=None).rules.count() == 4
    # an attained value as the cutoff is inclusive
    assert set(found(engine.mine_significant(example, tau=8 / 3, k_max=None).rules)) == {"ab", "abe"}


@pytest.mark.parametrize("measure,tau", [("chi2", 4.0), ("entropy", 0.0004), ("phi", 0.03)])
def test_pruned_equals_unpruned(lines, measure, tau):
    got = engine.mine_significant(lines, measure, tau=tau, k_max=2).rules
    truth = exhaustive.exhaustive(lines, measure, 2).filter(F.col("value") >= tau)
    r = compare.compare_rule_sets(got, truth).first()
    assert r.n_found == r.n_truth == r.n_common > 0


def test_levels_keep_their_invariants(lines):
    t = engine.mine_top(lines, k_max=3).trace.collect()
    assert t[1].q_logical == t[0].p_size * (t[0].p_size - 1) // 2
    assert all(a.tau_after <= b.tau_before + 1e-12 and a.p_size <= a.q_logical for a, b in zip(t, t[1:], strict=False))
    warm = engine.mine_top(lines, k_max=2, warm_start="greedy")
    assert warm.tau == pytest.approx(engine.mine_top(lines, k_max=2).tau)
    assert warm.trace.first().p_size <= t[0].p_size


def test_weights_nulls_and_repeats(spark):
    rows = [(1, ["a", "a", None], 1, 2), (2, None, 0, 1), (3, [], 0, 1), (4, ["a", "b"], None, 5), (5, ["b"], 0, 1)]
    df = spark.createDataFrame(rows, "tid long, items array<string>, label int, w long")
    enc = encode(Baskets.of(df, weight="w", keep=("label",)).with_conclusion(expr=F.col("label") == 1))
    assert (enc.n, enc.m) == (5, 2)
    assert found(engine.mine_significant(enc, tau=0.1, k_max=2).rules)["a"][:2] == (2, 2)
    b = Baskets.of(df, keep=("label",)).with_conclusion(expr=F.col("label") == 1)
    assert found(exhaustive.exhaustive(b, "chi2", 2)) == found(exhaustive.exhaustive(b.collapsed(), "chi2", 2))


@pytest.fixture(scope="module")
def messy(spark):
    """Repeated and null tids, weights, nulls, empty baskets: rows, and all itemsets' counts by sets."""
    rng = random.Random(12)
    rows = []
    for k in range(160):
        items = rng.choice((None, [], [rng.choice("abcdef") for _ in range(rng.randint(1, 6))] + [None] * (k % 3 == 0)))
        items = [rng.choice("abcdef") for _ in range(rng.randint(1, 6))] if k % 7 else items
        rows.append((rng.choice((None, 1, 2, 3, k)), items, rng.choice((0, 1, 1, None)), rng.choice((1, 1, 2, 5, 64))))
    truth = {}
    for size in (1, 2, 3):
        for ids in itertools.combinations("abcdef", size):
            own = [(w, c) for _, i, c, w in rows if c is not None and i and set(ids) <= set(i)]
            truth["".join(ids)] = (sum(w for w, _ in own), sum(w * c for w, c in own))
    return spark.createDataFrame(rows, "tid long, items array<string>, label int, w long"), {k: v for k, v in truth.items() if v[0]}


@pytest.mark.parametrize("strategy,block", [("combinations", 200_000), ("occurrence", 200_000), ("occurrence", 0), ("bitmap", 200_000), ("trie", 200_000), ("trie", 7)])
def test_counts_with_repeated_tids_and_weights(messy, strategy, block, monkeypatch):
    df, truth = messy
    monkeypatch.setattr(counting, "BROADCAST_ROWS", block)
    b = Baskets.of(df, weight="w", keep=("label",)).with_conclusion(expr=F.col("label") == 1)
    got = engine.mine_significant(b, tau=0.0, k_max=3, strategy=strategy, prune="none").rules
    shown = {"".join(r["items"]): (r["x"], r["y"]) for r in got.collect()}
    assert shown and all(truth[k] == v for k, v in shown.items())
    whole = {"".join(r["items"]): (r["x"], r["y"]) for r in exhaustive.exhaustive(b, "chi2", 3).filter("value > 0").collect()}
    assert shown == whole and set(shown) <= set(truth)


@pytest.mark.parametrize("n_best,batch", [(1, 1), (3, 2), (5, 64)])
def test_best_first_ends_with_the_optimum(messy, n_best, batch):
    df, _ = messy
    b = Baskets.of(df, weight="w", keep=("label",)).with_conclusion(expr=F.col("label") == 1)
    rules, info = search.mine_best_first(b, n_best=n_best, batch=batch, k_max=3)
    truth = sorted((r["value"] for r in exhaustive.exhaustive(b, "chi2", 3).collect()), reverse=True)[:n_best]
    assert sorted((r["value"] for r in rules.collect()), reverse=True) == pytest.approx(truth)


def test_variance_bound_is_the_same_with_cuts(spark):
    rng = random.Random(4)
    rows = [(k % 3, float(rng.randrange(-9, 9)), rng.randint(1, 3)) for k in range(300)]
    df = spark.createDataFrame(rows, "itemset_id int, nu double, w int")
    n, s = sum(w for *_, w in rows), sum(v * w for _, v, w in rows)
    plain, parted = ({r["itemset_id"]: (r["x"], r["bound"]) for r in bounds.variance_bound_exact(df, n=n, total=s, weight=F.col("w"), cuts=c).collect()} for c in ((), (-6.0, -1.0, 0.0, 5.0)))
    assert {k: v[0] for k, v in plain.items()} == {k: v[0] for k, v in parted.items()}
    assert [v[1] for _, v in sorted(plain.items())] == pytest.approx([v[1] for _, v in sorted(parted.items())])


def test_variance_mining(spark, sf):
    b = Baskets.of(views.order_attrs(spark, sf), nu="nu").only(pattern="^(ty|seg)=")
    exact, loose = (variance.mine_variance(b, n_best=3, k_max=2, bound=k) for k in ("exact", "bucketed"))
    same = lambda r: {tuple(x["items"]) for x in r.rules.collect()}
    assert same(exact) == same(loose) and exact.tau == pytest.approx(loose.tau)


def test_support_baselines(spark, sf):
    from pyspark.ml.fpm import FPGrowth

    b = Baskets.of(views.order_attrs(spark, sf)).only(pattern="^(ty|rf|seg)=")
    ours = {(tuple(r["items"]), r["x"]) for r in support.mine_frequent(b, 0.1, 3).itemsets.collect()}
    fp = FPGrowth(minSupport=0.1).fit(b.rows.select("items")).freqItemsets.filter(F.size("items") <= 3)
    assert ours == {(tuple(sorted(r["items"])), r["freq"]) for r in fp.collect()}
    two = {(tuple(r["items"]), r["x"]) for r in support.mine_frequent_sql(spark, b, 0.1).collect()}
    assert two == {x for x in ours if len(x[0]) < 3}


def test_rules_and_lost_rules(spark):
    b = Baskets.of(views.example8(spark))
    f = support.mine_frequent(b, 0.125, 3)
    r = {("".join(x["lhs"]), "".join(x["rhs"])): (x["support"], x["confidence"]) for x in support.derive_rules(f.itemsets, 0.5, f.n).collect()}
    assert r["ab", "c"] == (0.125, 0.5) and r["ab", "d"] == (0.25, 1.0) and r["a", "e"] == (0.5, 1.0)
    d = b.with_conclusion(items=["d"])
    assert support.mine_support_then_measure(d, 0.3, 2.0).count() == 0  # the significant pair has support 25 %
    strong = {"".join(x["items"]): x["strength"] for x in collective.mine_collective(b, 0.9, 3).collect()}
    assert strong["ab"] == pytest.approx(1.0)
    assert "abd" not in {"".join(x["items"]) for x in collective.mine_collective(b, 1.01, 3).collect()}


def test_other_searches(lines, example):
    points = exhaustive.exhaustive(lines, "chi2", 2)
    as_set = lambda d: {(r["x"], r["y"]) for r in d.select("x", "y").collect()}
    pts, bor, hul = as_set(points), as_set(search.border(points)), as_set(search.hull(points))
    assert hul <= bor <= pts
    best = points.orderBy(F.desc("value")).first()
    assert (best["x"], best["y"]) in hul
    rules, info = search.mine_best_first(Baskets(lines.rows, "r"), n_best=1, batch=500, k_max=2)
    assert rules.first()["value"] == pytest.approx(best["value"]) and info["rounds"] >= 1


def test_all_conclusions_match_single_ones(spark, sf):
    rows = views.order_attrs(spark, sf)
    one = conclusions.mine_all_conclusions(Baskets.of(rows), tau=0.5, conclusions=["ty=PROMO"], k_max=2)
    b = Baskets.of(rows).with_conclusion(items=["ty=PROMO"])
    truth = exhaustive.exhaustive(b, "chi2", 2).filter("value >= 0.5")
    r = compare.compare_rule_sets(one, truth).first()
    assert r.recall == 1.0 or r.n_common == r.n_truth


@pytest.mark.parametrize("k_max", [1, 2])
def test_all_conclusions_that_never_meet(spark, k_max):
    """Every conclusion, and a list of more than 1000, against sets: pairs without a common basket, too."""
    held = [{"a", "p"}, {"a", "q"}, {"a", "p"}, {"b", "q"}, {"b", "p"}, {"b", "q"}, {"a"}, {"b", "r"}, {"r", "p"}, {"a", "q", "p"}]
    b = Baskets.of(spark.createDataFrame([(k, sorted(s)) for k, s in enumerate(held)], "tid long, items array<string>"))
    names, n, tau, truth = sorted(set().union(*held)), len(held), 1.0, {}
    for c in names:
        for size in range(1, k_max + 1):
            for items in itertools.combinations([i for i in names if i != c], size):
                m, x, y = (sum(s <= h for h in held) for s in ({c}, set(items), {c, *items}))
                if 0 < x < n and (v := n * (n * y - m * x) ** 2 / (x * (n - x) * m * (n - m))) >= tau:
                    truth[c, items] = (y, round(v, 9))
    assert any(y == 0 for y, _ in truth.values())
    for asked in (None, [*names, *(f"none{k}" for k in range(1000))]):
        got = conclusions.mine_all_conclusions(b, tau=tau, conclusions=asked, k_max=k_max).collect()
        assert len(got) == len(truth) and {(r.conclusion, tuple(r["items"])): (r.y, round(r.value, 9)) for r in got} == truth


def test_planted_rule_is_recovered(spark):
    b, truth = synth.generate_planted(spark, synth.SyntheticSpec(n_tx=1500, n_items=1000, n_patterns=300))
    best = engine.mine_top(b, k_max=None).rules.collect()
    assert list(truth.assumption) in [sorted(r["items"]) for r in best]


def test_generator_and_axes(spark):
    spec = synth.SyntheticSpec(n_tx=800, n_items=200, n_patterns=100)
    b, truth = synth.generate_planted(spark, spec)
    sizes = [len(r["items"]) for r in b.rows.select("items").collect()]
    assert len(sizes) == 800 and 15 < sum(sizes) / 800 < 23 and max(sizes) < 60
    assert b.rows.exceptAll(synth.generate_planted(spark, spec)[0].rows.repartition(7)).isEmpty()
    run, fit = experiments.transactions_axis(spark, (400, 800), spec)
    rows = experiments.published_columns(run).collect()
    assert [r.n_tx for r in rows] == [400, 800] and all(r.q_2_is_all_pairs_of_p_1 and r.optimum_in_planted and r.p_1 <= r.q_1 <= 200 for r in rows)
    assert all(r.min_support_p_1 >= r.min_support_q_1 for r in rows) and set(fit) == {"r_squared", "log_slope"}
    rows = experiments.published_columns(experiments.items_axis(spark, (200, 2000), spec)[0]).collect()
    assert [r.n_items for r in rows] == [200, 2000] and all(r.optimum_in_planted for r in rows)


def test_sampled_start_keeps_the_optimum(lines):
    plain, warm = (engine.mine_top(lines, k_max=2, warm_start=w) for w in ("none", "sample"))
    assert warm.tau == pytest.approx(plain.tau) and warm.trace.first().tau_before > 0
    with pytest.raises(ValueError):
        engine.mine_top(lines, warm_start="other")


def test_readers_and_matrix(spark, tmp_path):
    (tmp_path / "b.txt").write_text("a b\n\nc a a\n")
    assert sorted(tuple(sorted(r["items"])) for r in tables.read_baskets(spark, str(tmp_path / "b.txt")).collect()) == [(), ("a", "a", "c"), ("a", "b")]
    m = spark.createDataFrame([(1, 1, 0), (2, 1, 1)], "t int, a int, b int")
    assert [r["items"] for r in tables.from_matrix(m, "t", ["a", "b"]).orderBy("tid").collect()] == [["a"], ["a", "b"]]


def test_cube_equals_combinations(spark):
    df = spark.createDataFrame([("x", 1, 1), ("x", 2, 0), ("y", 1, 1), (None, 1, 0)], "p string, q int, c int")
    cube = {(tuple(r["items"]), r["x"], r["y"]) for r in exhaustive.cube_itemsets(df.na.drop(), ["p", "q"], F.col("c") == 1).collect()}
    assert (("p=x", "q=1"), 1, 1) in cube and (("q=1",), 2, 2) in cube and len(cube) == 7


def test_stream_equals_batch(spark, sf, tmp_path):
    events = tables.read_table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    shape = lambda e: e.select("ts", F.array(F.concat(F.lit("ev="), "event_type")).alias("items"), (F.col("event_type") == "purchase").alias("p"))
    events.write.parquet(str(tmp_path / "in"))
    stream = shape(tables.stream_table(spark, str(tmp_path / "in"), events.schema))
    args = ([["ev=view"], ["ev=purchase"]], F.col("p"))
    q = contingency.stream_contingency(stream, *args, window="1 day").writeStream.format("memory").queryName("cells").outputMode("complete").start()
    q.processAllAvailable()
    q.stop()
    batch = contingency.stream_contingency(shape(events), *args, window="1 day")
    assert sorted(map(tuple, spark.sql("select * from cells").collect())) == sorted(map(tuple, batch.collect()))


def test_top_rules_over_all_conclusions(spark, sf):
    b = Baskets.of(views.order_attrs(spark, sf)).only(pattern="^(ty|rf|seg)=")
    every = conclusions.mine_all_conclusions(b, tau=0.0, k_max=2).collect()
    best = sorted((r.value for r in every), reverse=True)[:4]
    got = conclusions.mine_top_conclusions(b, n_best=4, k_max=2).collect()
    assert sorted((r.value for r in got), reverse=True)[:4] == pytest.approx(best) and min(r.value for r in got) == pytest.approx(best[-1])
    assert conclusions.mine_top_conclusions(Baskets(b.rows.filter("false")), n_best=2).count() == 0


def test_sinks_views_and_costs(spark, lines, tmp_path):
    result = {}
    cost = compare.cost(spark, lambda: result.update(r=engine.mine_top(lines, n_best=5, k_max=2)))
    assert cost["jobs"] > 3 and cost["stages"] >= cost["jobs"] // 2 and cost["tasks"] >= cost["stages"] and cost["shuffle_bytes"] > 0 and cost["rows_read"] > 0
    rules = result["r"].rules
    for fmt in ("parquet", "json", "csv"):
        tables.write_rules(rules, str(tmp_path / fmt), fmt)
    assert spark.read.parquet(str(tmp_path / "parquet")).count() == spark.read.json(str(tmp_path / "json")).count() == spark.read.csv(str(tmp_path / "csv"), header=True).count() == rules.count()
    with pytest.raises(ValueError):
        tables.write_rules(rules, str(tmp_path / "x"), "xml")
    names = sql.publish(spark, rules, result["r"].trace, "t_")
    assert spark.sql(f"SELECT max(level) FROM {names[1]}").first()[0] == 2 and spark.table(names[0]).count() == rules.count()
    sql.register_udtfs(spark)
    got = spark.sql("SELECT itemset, k FROM item_subsets(array('b', 'a', null, 'a'), 2)").collect()
    assert sorted((r.k, r.itemset) for r in got) == [(1, ["a"]), (1, ["b"]), (2, ["a", "b"])]
    assert spark.sql("SELECT * FROM item_subsets(cast(null as array<string>), 2)").count() == 0


def test_remining_a_stream(spark, tmp_path):
    rows = [(k, ["a", "b"] if k % 3 else ["b"], int(k % 3 > 0)) for k in range(30)]
    df = spark.createDataFrame(rows, "tid long, items array<string>, label int")
    df.write.parquet(str(tmp_path / "in"))
    seen = []

    def mine(batch):
        b = Baskets.of(batch, keep=("label",)).with_conclusion(expr=F.col("label") == 1)
        seen.append({"".join(r["items"]): r["value"] for r in engine.mine_top(b, k_max=1).rules.collect()})

    q = contingency.remine(tables.stream_table(spark, str(tmp_path / "in"), df.schema), mine, str(tmp_path / "check"))
    q.processAllAvailable()
    q.stop()
    assert seen and seen[-1]["a"] == pytest.approx(30.0)


def test_streamed_sessions_equal_batch(spark, sf, tmp_path):
    events = tables.read_table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    events.write.parquet(str(tmp_path / "in"))
    stream = contingency.session_baskets(tables.stream_table(spark, str(tmp_path / "in"), events.schema), "6 hours", "1 hour")
    q = stream.writeStream.format("memory").queryName("sessions").outputMode("append").start()
    q.processAllAvailable()
    q.stop()
    key = lambda r: (r["user_id"], r["start"], tuple(r["items"]), r["n_events"])
    batch = set(map(key, contingency.session_baskets(events, "6 hours").collect()))
    got = list(map(key, spark.sql("select * from sessions").collect()))
    last = events.agg(F.max("ts")).first()[0]
    # a session is given out once the watermark has passed its end
    import datetime

    closed = {key(r) for r in contingency.session_baskets(events, "6 hours").collect() if r["stop"] <= last - datetime.timedelta(hours=1)}
    assert set(got) <= batch and len(got) == len(set(got)) and closed <= set(got)


def test_empty_tables(spark):
    none = spark.createDataFrame([], "tid long, items array<string>, label int, v double, u double")
    b = Baskets.of(none, keep=("label",)).with_conclusion(expr=F.col("label") == 1)
    for run in (lambda: engine.mine_top(b), lambda: engine.mine_significant(b, tau=1.0), lambda: search.mine_best_first(b)):
        with pytest.raises(ConclusionDegenerateError):
            run()
    assert exhaustive.exhaustive(b).count() == 0 and support.mine_frequent(b, 0.1, 2).itemsets.count() == 0
    assert collective.mine_collective(b, 1.0, 3).count() == 0 and conclusions.mine_all_conclusions(b, tau=1.0, k_max=2).count() == 0
    points = spark.createDataFrame([], "x long, y long")
    assert search.border(points).count() == 0 and search.hull(points).count() == 0
    assert search.best_range(none, "v", F.col("label") == 1).count() == 0 and search.best_region(none, "v", "u", F.col("label") == 1).count() == 0
    v = Baskets.of(none, nu="v")
    assert variance.mine_variance(v, tau=0.1).rules.count() == 0 and variance.mine_variance(v, n_best=2, bound="bucketed").rules.count() == 0
