import math
import random

import pytest
from pyspark.sql import functions as F

from sigrules.functions import bounds, sql
from sigrules.functions import measures as ms


def tables(n_tables, seed=3, size=60):
    rng = random.Random(seed)
    out = []
    while len(out) < n_tables:
        n = rng.randint(4, size)
        m, x = rng.randint(1, n - 1), rng.randint(0, n)
        lo, hi = max(0, x - (n - m)), min(x, m)
        out.append((n, m, x, rng.randint(lo, hi)))
    return out


def test_closed_forms_agree(spark):
    df = spark.createDataFrame(tables(400), "n long, m long, x long, y long")
    n, m, x, y = (F.col(c) for c in "nmxy")
    rows = df.select(
        ms.chi_squared(n, m, x, y).alias("chi"), ms.chi_squared_cells(n, m, x, y).alias("cells"), ms.phi(n, m, x, y).alias("phi"), ms.gini_gain(n, m, x, y).alias("gini"),
        ms.gini_gain_two_class(n, m, x, y).alias("gini2"), ms.interclass_variance(n, m, x, y).alias("var"), ms.entropy_gain(n, m, x, y).alias("ent"), "n", "m", "x", "y",
    ).collect()
    for r in rows:
        assert r.chi == pytest.approx(r.cells, abs=1e-9)
        assert r.chi == pytest.approx(r.n * r.phi**2, abs=1e-9)
        assert r.gini == pytest.approx(r.chi * r.m * (r.n - r.m) / r.n**3, abs=1e-12)
        assert r.gini2 == pytest.approx(2 * r.gini)
        assert r.var == pytest.approx(r.n * r.gini, abs=1e-9)
        for name, value in (("chi2", r.chi), ("gini", r.gini), ("entropy", r.ent)):
            assert value == pytest.approx(ms.MEASURES[name].scalar(r.n, r.m, r.x, r.y), abs=1e-9)


@pytest.mark.parametrize("measure", ["chi2", "entropy", "gini", "phi"])
def test_bound_covers_supersets_and_equals_thresholds(measure):
    f = ms.MEASURES[measure].scalar
    u = lambda n, m, x, y: max(f(n, m, y, y), f(n, m, x - y, 0))
    rng = random.Random(11)
    for n, m, x, y in tables(1500, 5):
        y2 = rng.randint(0, y)
        x2 = y2 + rng.randint(0, x - y)
        assert f(n, m, x2, y2) <= u(n, m, x, y) + 1e-9
        assert u(n, m, x2, y2) <= u(n, m, x, y) + 1e-9
        tau = f(n, m, *rng.choice([(y, y), (max(1, x - y), 0)])) or 0.01
        need_y, need_rest = bounds.count_thresholds(measure, n, m, tau)
        assert (y >= need_y or x - y >= need_rest) == (u(n, m, x, y) >= tau * (1 - 1e-12))


def test_cutoffs():
    assert ms.cutoff_for_confidence(0.95) == pytest.approx(3.841458820694)
    assert ms.cutoff_for_confidence(0.99) == pytest.approx(6.634896601)
    assert ms.equivalent_tau(10.0, "chi2", "phi", 1000, 100) == pytest.approx(0.1)
    assert ms.equivalent_tau(ms.equivalent_tau(7.0, "chi2", "gini", 50, 20), "gini", "chi2", 50, 20) == pytest.approx(7.0)


def test_large_counts_stay_exact(spark):
    n = 10**11
    row = spark.range(1).select(ms.is_independent(n, n // 2, 2, 1).alias("i"), ms.direction(n, n // 2, n // 2, n // 4 + 1).alias("d")).first()
    assert row.i and row.d == "+"


def test_registering_refuses_what_is_not_convex():
    with pytest.raises(ValueError):
        ms.register_measure("bad", ms.chi_squared, lambda n, m, x, y: -ms.MEASURES["chi2"].scalar(n, m, x, y))
    ms.register_measure("double_chi", lambda *a: 2 * ms.chi_squared(*a), lambda *a: 2 * ms.MEASURES["chi2"].scalar(*a))
    assert "double_chi" in ms.MEASURES


def test_variance_bounds(spark):
    rng = random.Random(2)
    sets = {k: [round(rng.choice([rng.uniform(-5, 9), rng.randint(-2, 3)]), 1) for _ in range(rng.randint(1, 7))] for k in range(25)}
    rows = spark.createDataFrame([(k, float(v)) for k, vs in sets.items() for v in vs], "itemset_id long, nu double")
    n, total = 40, 17.0
    exact = {r.itemset_id: r.bound for r in bounds.variance_bound_exact(rows, n=n, total=total).collect()}
    edges = [-6.0, -1.0, 0.5, 3.0, 10.0]
    loose = {r.itemset_id: r.bound for r in bounds.variance_bound_bucketed(rows, edges, n=n, total=total).collect()}
    for k, vs in sets.items():
        best = 0.0
        for mask in range(1, 1 << len(vs)):
            part = [v for i, v in enumerate(vs) if mask >> i & 1]
            x, y = len(part), sum(part)
            best = max(best, (n * y - total * x) ** 2 / (n * x * (n - x)))
        assert exact[k] == pytest.approx(best, abs=1e-9)
        assert loose[k] >= exact[k] - 1e-9


def test_sql_functions(spark):
    sql.register(spark)
    r = spark.sql("SELECT chi2_2x2(8, 4, 2, 2) AS chi, phi_coef(8, 4, 2, 2) AS phi, gini_gain(8, 4, 2, 2) AS gini, entropy_gain(8, 4, 2, 2) AS ent, superset_bound(8, 4, 4, 2) AS u, interclass_var(8, 4D, 2, 2D) AS v").first()
    assert (r.chi, r.u) == (pytest.approx(8 / 3), pytest.approx(8 / 3))
    assert r.phi == pytest.approx(0.57735, abs=1e-4) and r.gini == pytest.approx(1 / 12) and r.ent == pytest.approx(0.2158, abs=1e-4)
    assert r.v == pytest.approx(8 / 12)
    assert math.isclose(ms.MEASURES["phi"].scalar(8, 4, 2, 2), r.phi)
