"""Haar wavelets on top of count histograms: stored and merged, not queried."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

R2 = 2**0.5


def haar(a: np.ndarray) -> np.ndarray:
    """Orthonormal transform along the last axis; length a power of two."""
    out = a.astype(float).copy()
    n = out.shape[-1]
    while n > 1:
        even, odd = out[..., 0:n:2].copy(), out[..., 1:n:2].copy()
        out[..., : n // 2], out[..., n // 2 : n] = (even + odd) / R2, (even - odd) / R2
        n //= 2
    return out


def unhaar(a: np.ndarray) -> np.ndarray:
    out = a.astype(float).copy()
    n = 1
    while n < out.shape[-1]:
        s, d = out[..., :n].copy(), out[..., n : 2 * n].copy()
        out[..., 0 : 2 * n : 2], out[..., 1 : 2 * n : 2] = (s + d) / R2, (s - d) / R2
        n *= 2
    return out


def haar_level(hist: DataFrame) -> DataFrame:
    """One level in native operators: syn_id, ix (pair), s, d."""
    even = F.sum(F.when(F.col("ix") % 2 == 0, F.col("v"))).alias("a")
    odd = F.sum(F.when(F.col("ix") % 2 == 1, F.col("v"))).alias("b")
    g = hist.groupBy("syn_id", F.floor(F.col("ix") / 2).cast("int").alias("ix")).agg(even, odd)
    a, b = F.coalesce("a", F.lit(0)), F.coalesce("b", F.lit(0))
    return g.select("syn_id", "ix", ((a + b) / R2).alias("s"), ((a - b) / R2).alias("d"))


def build_wavelet(hist: DataFrame, res: tuple[int, int], keep: int) -> DataFrame:
    """syn_id, cx, cy, coef: the ``keep`` largest coefficients of each file's grid (ix, iy, v; a 1D histogram has iy = 0)."""
    nx, ny = (1 << (r - 1).bit_length() for r in res)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        grid = np.zeros((nx, ny))
        np.add.at(grid, (frame["ix"].to_numpy(), frame["iy"].to_numpy()), frame["v"].to_numpy())
        c = haar(haar(grid).T).T
        cx, cy = np.nonzero(np.abs(c) > 1e-12)
        order = np.lexsort((cy, cx, -np.round(np.abs(c[cx, cy]), 9)))[:keep]
        return pd.DataFrame({"syn_id": frame["syn_id"].iloc[0], "cx": cx[order].astype(np.int32), "cy": cy[order].astype(np.int32), "coef": c[cx, cy][order]})

    src = hist if "iy" in hist.columns else hist.withColumn("iy", F.lit(0))
    return src.select("syn_id", "ix", "iy", "v").groupBy("syn_id").applyInPandas(run, "syn_id string, cx int, cy int, coef double")


def merge_wavelets(coefs: DataFrame, keep: int) -> DataFrame:
    """Same-grid merge: coefficients add, then the largest stay."""
    s = coefs.groupBy("cx", "cy").agg(F.sum("coef").alias("coef"))
    return s.orderBy(F.round(F.abs("coef"), 9).desc(), "cx", "cy").limit(keep)
