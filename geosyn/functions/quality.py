"""Skew and expected error of a histogram answer, as column expressions inside whole-stage code."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Defaults of the experiments.
K, EPS, PEAK = 0.5, 1e-6, 0.5
NODES = 64


def _c(x) -> Column:
    return x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(float(x))


def beta_shape(dk, k: float = K, eps: float = EPS) -> Column:
    """Both shape parameters of the symmetric beta model, from a skew."""
    return F.lit(float(k)) / (_c(dk) + F.lit(float(eps))) + F.lit(1.0)


def _area(upper: Column, power: Column, nodes: int) -> Column:
    """Simpson's rule for cos(t)**power from 0 to ``upper``."""
    step = upper / F.lit(float(nodes))
    coef = lambda i: F.when((i == 0) | (i == nodes), 1.0).when(i % 2 == 1, 4.0).otherwise(2.0)
    total = F.aggregate(F.sequence(F.lit(0), F.lit(nodes)), F.lit(0.0), lambda acc, i: acc + coef(i) * F.pow(F.cos(i * step), power))
    return total * step / F.lit(3.0)


def error_ratio(rho, shape, nodes: int = NODES) -> Column:
    """1 - P(a < X < b) for a symmetric beta X and the centred window of width ``rho``.

    With t = asin(rho) the probability is the ratio of two integrals of cos**(2 shape - 1), so no gamma function is
    needed; beyond 12 / sqrt(2 shape) the integrand is nothing, which keeps shapes of 5e5 resolved.
    """
    rho, shape = _c(rho), _c(shape)
    power = F.lit(2.0) * shape - F.lit(1.0)
    cap = F.least(F.lit(math.pi / 2), F.lit(12.0) / F.sqrt(F.lit(2.0) * shape))
    inside = _area(F.least(F.asin(F.least(rho, F.lit(1.0))), cap), power, nodes) / _area(cap, power, nodes)
    return F.when(rho >= 1, F.lit(0.0)).when(rho <= 0, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), F.lit(1.0) - inside))


def _area_np(upper: np.ndarray, power: np.ndarray, nodes: int) -> np.ndarray:
    coef = np.where(np.arange(nodes + 1) % 2 == 1, 4.0, 2.0)
    coef[[0, -1]] = 1.0
    grid = np.arange(nodes + 1) / nodes
    return (np.cos(upper[..., None] * grid) ** power[..., None]) @ coef * upper / nodes / 3


def whole_area_np(shape: np.ndarray, nodes: int = NODES) -> np.ndarray:
    """The integral under the whole curve of each shape, which :func:`error_ratio_np` takes if it is known."""
    shape = np.asarray(shape, float)
    return _area_np(np.minimum(math.pi / 2, 12 / np.sqrt(2 * shape)), 2 * shape - 1, nodes)


def error_ratio_np(rho: np.ndarray, shape: np.ndarray, nodes: int = NODES, whole: np.ndarray | None = None) -> np.ndarray:
    """The same for numpy arrays, for the merging loop."""
    rho, shape = np.broadcast_arrays(np.asarray(rho, float), np.asarray(shape, float))
    cap = np.minimum(math.pi / 2, 12 / np.sqrt(2 * shape))
    r = 1 - _area_np(np.minimum(np.arcsin(np.clip(rho, 0, 1)), cap), 2 * shape - 1, nodes) / (whole_area_np(shape, nodes) if whole is None else whole)
    return np.where(rho >= 1, 0.0, np.where(rho <= 0, 1.0, np.maximum(r, 0.0)))


def with_density(hist: DataFrame) -> DataFrame:
    """Density of each bucket or cell; nothing is stored for it."""
    size = F.col("hi") - F.col("lo") if "lo" in hist.columns else (F.col("xhi") - F.col("xlo")) * (F.col("yhi") - F.col("ylo"))
    return hist.withColumn("d", F.col("v") / size)


def skewness(hist: DataFrame, kind: str = "mad", eps: float = EPS) -> DataFrame:
    """syn_id, med, spread, dk.

    ``mad``: median absolute deviation over the median (literal; 0 as soon as half the buckets share a density);
    ``mean_abs``: mean absolute deviation over the mean; ``mad_nonempty``: as ``mad`` over buckets that hold rows.
    """
    d = with_density(hist).select("syn_id", "d")
    if kind == "mad_nonempty":
        d = d.filter("d > 0")
    mid, agg = (F.avg, F.avg) if kind == "mean_abs" else (F.median, F.median)
    centre = d.groupBy("syn_id").agg(mid("d").alias("med"))
    spread = d.join(centre, "syn_id").groupBy("syn_id").agg(F.first("med").alias("med"), agg(F.abs(F.col("d") - F.col("med"))).alias("spread"))
    return spread.withColumn("dk", F.col("spread") / (F.col("med") + F.lit(float(eps))))


def shapes(hist: DataFrame, k: float = K, eps: float = EPS, kind: str = "mad") -> DataFrame:
    return skewness(hist, kind, eps).select("syn_id", "dk", beta_shape("dk", k, eps).alias("shape"))
