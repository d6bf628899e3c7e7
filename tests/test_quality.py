import numpy as np
import pytest
from pyspark.sql import functions as F

from geosyn.functions import quality as q


def brute(rho, shape, n=400_000):
    """Midpoint rule for the central mass of a symmetric beta."""
    x = (np.arange(n) + 0.5) / n
    logp = (shape - 1) * (np.log(x) + np.log1p(-x))
    p = np.exp(logp - logp.max())
    inside = np.abs(x - 0.5) < rho / 2
    return 1 - p[inside].sum() / p.sum()


@pytest.mark.parametrize("shape", [1.0, 1.5, 6.51, 52.23, 101.0])
@pytest.mark.parametrize("rho", [0.1, 1 / 3, 2 / 3, 0.95])
def test_error_ratio_against_quadrature(shape, rho):
    assert float(q.error_ratio_np(rho, shape)) == pytest.approx(brute(rho, shape), abs=2e-4)


def test_error_ratio_huge_shape():
    assert float(q.error_ratio_np(0.001, 5e5)) == pytest.approx(0.31731, abs=1e-4)


def test_native_equals_numpy(spark):
    rows = [(r, s) for r in (0.0, 0.05, 0.4, 1.0, 1.2) for s in (1.0, 3.0, 52.0, 500001.0)]
    got = spark.createDataFrame(rows, "rho double, shape double").select("rho", "shape", q.error_ratio("rho", "shape").alias("r")).toPandas()
    assert np.allclose(got["r"], q.error_ratio_np(got["rho"].to_numpy(), got["shape"].to_numpy()), atol=1e-9)


def test_error_falls_with_overlap_and_shape():
    r = q.error_ratio_np(np.linspace(0, 1, 21)[:, None], np.array([1.0, 2.0, 8.0, 64.0])[None, :])
    assert (np.diff(r, axis=0) <= 1e-12).all() and (np.diff(r[1:-1], axis=1) <= 1e-12).all()
    assert (r[0] == 1).all() and (r[-1] == 0).all()


def test_worked_example(spark):
    from geosyn.queries import _worked

    hist = spark.createDataFrame([(0.0, 15.0, 140.0), (15.0, 30.0, 550.0), (30.0, 45.0, 350.0)], "lo double, hi double, v double")
    got = {(r["q_id"], r["shape"]): (round(r["ans"]), r["err"]) for r in _worked(spark, hist).collect()}
    assert [got[(k, 6.51)][0] for k in (1, 2, 3)] == [47, 140, 277]
    assert got[(1, 6.51)][1] == pytest.approx(0.22, abs=0.005) and got[(2, 6.51)][1] == 0 and got[(3, 6.51)][1] == pytest.approx(0.08, abs=0.005)
    assert got[(1, 52.23)][1] == pytest.approx(0.0005, abs=5e-5) and got[(3, 52.23)][1] == pytest.approx(0.0002, abs=6e-5)


@pytest.mark.parametrize("name", ["error_ratio", "error_ratio_sensitivity", "motivation_layouts", "worked_example"])
def test_given_table_is_read(spark, sf, name):
    from geosyn import queries

    assert {f.rsplit("/", 1)[-1] for f in queries.queries()[name](spark, sf).inputFiles()} == {"events.parquet"}


def test_skew_and_shape(spark):
    rows = [("a", 0, 0.0, 1.0, 35.0), ("a", 1, 1.0, 2.0, 35.0), ("a", 2, 2.0, 3.0, 35.67)]
    h = spark.createDataFrame(rows, "syn_id string, ix int, lo double, hi double, v double")
    assert q.skewness(h, eps=1e-2).first()["dk"] == 0
    one = spark.range(1).select(q.beta_shape(F.lit(0.0), 1.0, 1e-2).alias("a"), q.beta_shape(F.lit(0.1714), 1.0, 1e-2).alias("b")).first()
    assert one["a"] == pytest.approx(101) and one["b"] == pytest.approx(6.51, abs=0.01)


def test_most_buckets_empty_looks_even(spark):
    """The literal measure calls a sparse grid even; the other kinds do not."""
    h = spark.createDataFrame([("a", k, float(k), k + 1.0, 100.0 * (k == 3)) for k in range(8)], "syn_id string, ix int, lo double, hi double, v double")
    assert q.skewness(h).first()["dk"] == 0
    assert q.skewness(h, "mean_abs").first()["dk"] > 1
