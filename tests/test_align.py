from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from geosyn.functions.quality import error_ratio_np
from geosyn.operators import align as al
from geosyn.operators import estimate as es
from geosyn.operators import reshape as re_
from geosyn.operators.histogram import hist1d

SCHEMA = "syn_id string, ix int, lo double, hi double, v double"


def sources(seed, files=3, buckets=4):
    rng = np.random.default_rng(seed)
    lo, hi, d, shape = [], [], [], []
    for _ in range(files):
        a, b = np.sort(rng.uniform(0, 10, 2))
        e = np.linspace(a, b + 0.5, buckets + 1)
        lo += e[:-1].tolist()
        hi += e[1:].tolist()
        d += rng.uniform(0, 9, buckets).tolist()
        shape += [rng.uniform(1, 30)] * buckets
    return tuple(np.array(x) for x in (lo, hi, d, shape))


def objective(edges, lo, hi, d, shape, w, base):
    total = 0.0
    for a, b in zip(edges[:-1], edges[1:]):
        met = np.flatnonzero((lo < b) & (hi > a))
        over = np.minimum(hi[met], b) - np.maximum(lo[met], a)
        total += w * error_ratio_np(over / (b - a if base == "target" else hi[met] - lo[met]), shape[met]).sum()
        total += (1 - w) * sum(abs(d[i] - d[j]) for i, j in combinations(met, 2))
    return total


def brute_greedy(edges, m, cost):
    edges = list(edges)
    while len(edges) - 1 > m:
        base = cost(edges)
        scores = [(round(cost(edges[:k] + edges[k + 1 :]) - base, 9), edges[k - 1], k) for k in range(1, len(edges) - 1)]
        edges.pop(min(scores)[2])
    return np.array(edges)


@pytest.mark.parametrize("w", [0.0, 0.5, 1.0])
@pytest.mark.parametrize("base", ["target", "source"])
def test_greedy_equals_brute_force(w, base):
    lo, hi, d, shape = sources(4)
    edges = np.unique(np.concatenate([lo, hi]))
    keep = al.greedy_merge(edges, 5, al.DataDriven(lo, hi, d, shape, w, base))
    want = brute_greedy(edges, 5, lambda e: objective(e, lo, hi, d, shape, w, base))
    assert np.allclose(edges[keep], want)


def test_query_driven_errors_are_tracked():
    rng = np.random.default_rng(2)
    edges = np.sort(rng.uniform(0, 10, 15))
    density = rng.uniform(0, 5, 14)
    q = np.sort(rng.uniform(0, 10, (12, 2)), axis=1)
    obj = al.QueryDriven(edges, density, q[:, 0], q[:, 1])
    keep = edges[al.greedy_merge(edges, 6, obj)]
    mass = np.concatenate([[0], np.cumsum(density * np.diff(edges))])
    cum = lambda x: np.interp(x, keep, np.interp(keep, edges, mass))
    c = np.clip(q, edges[0], edges[-1])
    exact = np.interp(c[:, 1], edges, mass) - np.interp(c[:, 0], edges, mass)
    assert np.allclose(obj.error, cum(c[:, 1]) - cum(c[:, 0]) - exact)


@settings(max_examples=25, deadline=None)
@given(st.lists(st.floats(0, 20), min_size=4, max_size=8), st.integers(1, 4))
def test_exact_layout_is_best(density, m):
    edges = np.arange(len(density) + 1.0)
    sse = lambda cut: sum(float(((x := np.array(density[a:b])) - x.mean()).__pow__(2).sum()) for a, b in zip(cut[:-1], cut[1:]))
    best = min(sse([0, *c, len(density)]) for c in combinations(range(1, len(density)), min(m, len(density)) - 1))
    assert sse(al.optimal_sse(edges, np.array(density), min(m, len(density)))) == pytest.approx(best, abs=1e-6)
    assert sse(al.greedy_merge(edges, m, al.SquaredError(edges, np.array(density)))) >= best - 1e-6


def test_cells_start_without_error():
    lo, hi, d, shape = sources(7)
    edges = np.unique(np.concatenate([lo, hi]))
    obj = al.DataDriven(lo, hi, d, shape, 1.0, "target")
    assert sum(obj.cost(s, a, b) for s, a, b in zip(obj.start(edges), edges, edges[1:])) == 0


def frame(spark, seed=1):
    lo, hi, d, _ = sources(seed)
    return spark.createDataFrame([(f"f{k // 4}", k % 4, float(a), float(b), float(x * (b - a))) for k, (a, b, x) in enumerate(zip(lo, hi, d))], SCHEMA)


@pytest.mark.parametrize("strategy", ["data_driven", "voptimal", "uniform", "random", "query_driven"])
def test_layouts_cover_and_keep_mass(spark, strategy):
    h = frame(spark)
    q = spark.createDataFrame([(k, k * 1.0, k + 2.5) for k in range(7)], "q_id long, lo double, hi double")
    lay = al.align(h, 5, strategy, queries=q).orderBy("b_ix").toPandas()
    assert len(lay) == 5 and (lay["hi"].to_numpy()[:-1] == lay["lo"].to_numpy()[1:]).all()
    ends = h.agg(F.min("lo"), F.max("hi"), F.sum("v")).first()
    assert lay["lo"].iloc[0] == ends[0] and lay["hi"].iloc[-1] == ends[1]
    got = re_.merge(re_.reshape_counts(h, spark.createDataFrame(lay)), spark.createDataFrame(lay)).agg(F.sum("v")).first()[0]
    assert got == pytest.approx(ends[2])


def test_full_rate_equals_unmerged(spark):
    h = frame(spark)
    q = spark.createDataFrame([(k, k * 0.9 - 1, k + 2.5) for k in range(9)], "q_id long, lo double, hi double")
    lay = al.align(h, 1.0)
    a = es.range_est(re_.merge(re_.reshape_counts(h, lay), lay), q).orderBy("q_id").toPandas()["est"]
    b = es.unmerged_search(h, q).orderBy("q_id").toPandas()["est"]
    assert np.allclose(a, b, atol=1e-9)


def test_one_slab_is_the_plain_loop_and_slabs_cover(spark):
    h = frame(spark, 3)
    plain = al.align(h, 6).toPandas()
    lo, hi = (h.orderBy("syn_id", "ix").toPandas()[c].to_numpy() for c in ("lo", "hi"))
    assert len(plain) == 6
    slabs = al.align(h, 6, slabs=3).orderBy("lo").toPandas()
    assert slabs["lo"].iloc[0] == lo.min() and slabs["hi"].iloc[-1] == hi.max() and (slabs["hi"].to_numpy()[:-1] == slabs["lo"].to_numpy()[1:]).all()


def test_bad_and_empty_budgets(spark):
    with pytest.raises(ValueError):
        al.align(frame(spark), 0)
    assert al.align(spark.createDataFrame([], SCHEMA), 4).count() == 0


def test_degenerate_files(spark):
    pts = spark.createDataFrame([("a", 5.0), ("b", None), ("b", float("nan")), ("c", 1.0), ("c", 1.0), ("d", -3.0), ("d", 7.0)], "file_id string, y double")
    h = hist1d(pts, "y", 4)
    assert {r[0]: r[1] for r in h.groupBy("syn_id").agg(F.sum("v")).collect()} == {"a": 1, "c": 2, "d": 2}
    assert h.filter("hi <= lo").count() == 0


def test_no_nested_loops(spark):
    h = frame(spark)
    lay = al.align(h, 5, "uniform")
    q = spark.createDataFrame([(1, 0.0, 3.0)], "q_id long, lo double, hi double")
    plan = es.range_est(re_.merge(re_.reshape_counts(h, lay), lay), q)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
