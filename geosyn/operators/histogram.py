"""Count histograms per file: one aggregation builds those of all files."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def file_extents(points: DataFrame, dims=("x", "y")) -> DataFrame:
    """Range index: file_id, n_items and the range of each axis. Null and NaN coordinates take no part."""
    aggs = [F.count(F.lit(1)).alias("n_items")]
    for d in dims:
        aggs += [F.min(d).alias(d + "lo"), F.max(d).alias(d + "hi")]
    return clean(points, dims).groupBy("file_id").agg(*aggs)


def clean(points: DataFrame, dims) -> DataFrame:
    for d in dims:
        points = points.filter(F.col(d).isNotNull() & ~F.isnan(d))
    return points


def widened(hi: str, lo: str) -> Column:
    """An axis of no extent gets a tiny one, so that single points and constants have a bucket."""
    return F.when(F.col(hi) > F.col(lo), F.col(hi)).otherwise(F.col(lo) + 1e-9 * F.greatest(F.lit(1.0), F.abs(lo)))


def bucket_of(x, lo, hi, buckets) -> Column:
    return F.least(F.floor((x - lo) / ((hi - lo) / buckets)), F.lit(buckets - 1)).cast("int")


def bound(ix: Column, lo: Column, hi: Column, buckets: int) -> Column:
    return F.when(ix >= buckets, hi).otherwise(lo + ix * ((hi - lo) / F.lit(float(buckets))))


def hist1d(points: DataFrame, col: str, buckets: int, extent: tuple[float, float] | None = None) -> DataFrame:
    """Equal-width buckets over each file's own range (or a fixed one): syn_id, ix, lo, hi, v; empty buckets too.

    Values outside a fixed extent are counted in its end buckets.
    """
    pts = clean(points, [col]).select("file_id", F.col(col).cast("double").alias("p"))
    if extent:
        lo, hi = F.lit(float(extent[0])), F.lit(float(extent[1]))
        ix = F.greatest(F.lit(0), bucket_of(F.col("p"), lo, hi, buckets))
        counts = pts.groupBy("file_id", ix.alias("ix")).agg(F.count(F.lit(1)).alias("v"))
        grid = counts.select("file_id").distinct()
    else:
        ext = pts.groupBy("file_id").agg(F.min("p").alias("e_lo"), F.max("p").alias("top")).select("file_id", "e_lo", widened("top", "e_lo").alias("e_hi"))
        lo, hi = F.col("e_lo"), F.col("e_hi")
        counts = pts.join(ext, "file_id").groupBy("file_id", bucket_of(F.col("p"), lo, hi, buckets).alias("ix")).agg(F.count(F.lit(1)).alias("v"))
        grid = ext
    dense = grid.withColumn("ix", F.explode(F.sequence(F.lit(0), F.lit(buckets - 1))))
    out = dense.join(counts, ["file_id", "ix"], "left")
    return out.select(F.col("file_id").alias("syn_id"), "ix", bound(F.col("ix"), lo, hi, buckets).alias("lo"), bound(F.col("ix") + 1, lo, hi, buckets).alias("hi"), F.coalesce("v", F.lit(0)).cast("long").alias("v"))


def hist1d_depth(points: DataFrame, col: str, buckets: int, exact: bool = True) -> DataFrame:
    """Equal-depth buckets: bounds at quantiles of each file; equal bounds collapse. The bounds are the partition function."""
    pts = clean(points, [col]).select("file_id", F.col(col).cast("double").alias("p"))
    marks = [k / buckets for k in range(buckets + 1)]
    q = F.percentile("p", marks) if exact else F.percentile_approx("p", marks, 10_000)
    bounds = pts.groupBy("file_id").agg(F.array_sort(F.array_distinct(q)).alias("b"))
    bounds = bounds.withColumn("b", F.when(F.size("b") == 1, F.array(F.col("b")[0], F.col("b")[0] + 1e-9 * F.greatest(F.lit(1.0), F.abs(F.col("b")[0])))).otherwise(F.col("b")))
    ix = F.least(F.size(F.filter("b", lambda e: e <= F.col("p"))) - 1, F.size("b") - 2)
    counts = pts.join(bounds, "file_id").groupBy("file_id", ix.alias("ix")).agg(F.count(F.lit(1)).alias("v"))
    dense = bounds.select("file_id", "b", F.explode(F.sequence(F.lit(0), F.size("b") - 2)).alias("ix"))
    out = dense.join(counts, ["file_id", "ix"], "left")
    return out.select(F.col("file_id").alias("syn_id"), "ix", F.col("b")[F.col("ix")].alias("lo"), F.col("b")[F.col("ix") + 1].alias("hi"), F.coalesce("v", F.lit(0)).cast("long").alias("v"))


def hist2d(points: DataFrame, res: tuple[int, int]) -> DataFrame:
    """Grid over each file's own extent: syn_id, ix, iy, bounds, v; only cells that hold points."""
    pts = clean(points, ["x", "y"]).select("file_id", "x", "y")
    ext = file_extents(pts).select("file_id", F.col("xlo").alias("ex0"), widened("xhi", "xlo").alias("ex1"), F.col("ylo").alias("ey0"), widened("yhi", "ylo").alias("ey1"))
    rx, ry = res
    ix, iy = bucket_of(F.col("x"), F.col("ex0"), F.col("ex1"), rx), bucket_of(F.col("y"), F.col("ey0"), F.col("ey1"), ry)
    counts = pts.join(ext, "file_id").groupBy("file_id", ix.alias("ix"), iy.alias("iy")).agg(F.count(F.lit(1)).alias("v"))
    x0, x1, y0, y1 = (F.col(c) for c in ("ex0", "ex1", "ey0", "ey1"))
    return counts.join(ext, "file_id").select(
        F.col("file_id").alias("syn_id"), "ix", "iy", bound(F.col("ix"), x0, x1, rx).alias("xlo"), bound(F.col("ix") + 1, x0, x1, rx).alias("xhi"), bound(F.col("iy"), y0, y1, ry).alias("ylo"), bound(F.col("iy") + 1, y0, y1, ry).alias("yhi"), F.col("v").cast("long").alias("v")
    )


def marginal(hist: DataFrame, dim: str) -> DataFrame:
    """Histogram of one axis from a grid's cells, in 1D form; rows of the grid without points are missing and count as empty."""
    return hist.groupBy("syn_id", F.col("i" + dim).alias("ix"), F.col(dim + "lo").alias("lo"), F.col(dim + "hi").alias("hi")).agg(F.sum("v").alias("v"))


def res_for_budget(budget_bytes: int, kind: str = "count", dims: int = 2) -> int:
    """Cells per axis for a budget, at 8 bytes a number; a geometric cell holds four."""
    per = 8 * (4 if kind == "geometric" else 1)
    return max(1, int(round((budget_bytes / per) ** (1 / dims))))
