"""Pairs counted by blocks of items."""

import random
from collections import Counter
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from sigrules.functions import measures as ms
from sigrules.operators import counting, engine
from sigrules.operators.baskets import Baskets, encode


@pytest.fixture(scope="module")
def weighted(spark):
    draw = random.Random(5)
    names = [f"i{k}" for k in range(40)]
    rows = [(k % 50, [names[min(39, int(draw.expovariate(0.12)))] for _ in range(draw.randint(0, 12))], draw.randint(1, 4), draw.random() < 0.3) for k in range(300)]
    b = Baskets.of(spark.createDataFrame(rows, "tid long, items array<string>, w long, c boolean"), weight="w", keep=("c",))
    return rows, encode(b.with_conclusion(expr=F.col("c")))


def plain(rows):
    x, y = Counter(), Counter()
    for _, items, w, c in rows:
        for pair in combinations(sorted(set(items)), 2):
            x[pair] += w
            y[pair] += w * c
    return {pair: (x[pair], y[pair]) for pair in x}


@pytest.mark.parametrize("items,chunk,merged,width", [(3000, 4_000_000, 1_000_000, 2_000_000), (7, 60, 40, 25), (1, 1, 1, 1)])
def test_blocks_count_every_pair(weighted, monkeypatch, items, chunk, merged, width):
    rows, enc = weighted
    for name, value in (("BLOCK_ITEMS", items), ("CHUNK", chunk), ("MERGED", merged), ("SLICE", width)):
        monkeypatch.setattr(counting, name, value)
    got = engine.mine_significant(enc, tau=0.0, k_max=2, prune="none")
    want = plain(rows)
    chi = {p: ms.MEASURES["chi2"].scalar(enc.n, enc.m, *v) for p, v in want.items()}
    pairs = {tuple(r["items"]): (r["x"], r["y"]) for r in got.rules.collect() if r["k"] == 2}
    assert pairs == {p: v for p, v in want.items() if chi[p] > 0}
    trace = {r["level"]: r for r in got.trace.collect()}[2]
    assert trace["strategy"] == "blocks" and trace["q_counted"] == trace["p_size"] == len(want)


@pytest.mark.parametrize("options", [{}, {"k_max": 2, "positive_only": True}, {"reduce": "generators"}])
def test_blocks_agree_with_occurrences(weighted, monkeypatch, options):
    _, enc = weighted
    monkeypatch.setattr(counting, "BLOCK_ITEMS", 7)
    options = {"k_max": 3} | options
    for mine in (lambda s: engine.mine_significant(enc, tau=6.0, strategy=s, **options), lambda s: engine.mine_top(enc, n_best=5, strategy=s, **options)):
        a, b = mine("auto"), mine("occurrence")
        assert sorted(map(str, a.rules.collect())) == sorted(map(str, b.rules.collect())) and a.tau == b.tau
        assert a.trace.drop("strategy", "wall_ms").collect() == b.trace.drop("strategy", "wall_ms").collect()


def test_only_rules_of_the_last_level_are_written(weighted, monkeypatch):
    """All pairs that occur were written before: on larger tables many times the input."""
    rows, enc = weighted
    written = {}
    keep = engine.materialize

    def spy(df, label, settle=False):
        written[label] = keep(df, label, settle)
        return written[label]

    monkeypatch.setattr(engine, "materialize", spy)
    result = engine.mine_significant(enc, tau=12.0, k_max=2)
    pairs = result.rules.filter("k = 2").count()
    assert 0 < pairs < len(plain(rows)) and written["level-2"].filter("x is not null").count() == pairs
    assert {r["level"]: r["q_counted"] for r in result.trace.collect()}[2] <= len(plain(rows))
