"""Reshaping sources into a layout and merging them there, as equi-joins on axis maps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosyn.operators.rangejoin import interval_join


def axis_map(buckets: DataFrame, layout: DataFrame) -> DataFrame:
    """syn_id, src_ix, b_ix, share_src (overlap / source length), share_tgt (overlap / target length) of one axis.

    buckets: syn_id, ix, lo, hi of that axis, distinct. A 2D reshape is two such maps, never a 2D range join.
    """
    width = buckets.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0] or 1.0
    src = buckets.select("syn_id", F.col("ix").alias("src_ix"), F.col("lo").alias("s_lo"), F.col("hi").alias("s_hi"))
    tgt = layout.select("b_ix", "lo", "hi")
    both = interval_join(src, tgt, width, ("s_lo", "s_hi"), ("lo", "hi"))
    over = F.least("hi", "s_hi") - F.greatest("lo", "s_lo")
    return both.select("syn_id", "src_ix", "b_ix", (over / (F.col("s_hi") - F.col("s_lo"))).alias("share_src"), (over / (F.col("hi") - F.col("lo"))).alias("share_tgt"))


def reshape_counts(hist: DataFrame, layout: DataFrame) -> DataFrame:
    """1D counts of every source in the layout's buckets: value times overlap over source length."""
    m = axis_map(hist.select("syn_id", "ix", "lo", "hi"), layout).withColumnRenamed("src_ix", "ix")
    return hist.select("syn_id", "ix", "v").join(m, ["syn_id", "ix"]).groupBy("syn_id", "b_ix").agg(F.sum(F.col("v") * F.col("share_src")).alias("v"))


def reshape_ratio(hist: DataFrame, layout: DataFrame, clip: bool = True) -> DataFrame:
    """1D ratio values in the layout's buckets: value times overlap (``clip``) or whole source length, over target length."""
    m = axis_map(hist.select("syn_id", "ix", "lo", "hi"), layout).withColumnRenamed("src_ix", "ix")
    share = F.col("share_tgt") if clip else F.col("share_tgt") / F.col("share_src")
    return hist.select("syn_id", "ix", "v").join(m, ["syn_id", "ix"]).groupBy("syn_id", "b_ix").agg(F.sum(F.col("v") * share).alias("v"))


def merge(reshaped: DataFrame, layout: DataFrame) -> DataFrame:
    """Merged histogram: b_ix, lo, hi, v. Sums per target range; buckets without sources hold 0."""
    sums = reshaped.groupBy("b_ix").agg(F.sum("v").alias("v"))
    return layout.join(sums, "b_ix", "left").select("b_ix", "lo", "hi", F.coalesce("v", F.lit(0.0)).alias("v"))


def axis_bounds(hist: DataFrame, dim: str) -> DataFrame:
    return hist.select("syn_id", F.col("i" + dim).alias("ix"), F.col(dim + "lo").alias("lo"), F.col(dim + "hi").alias("hi")).distinct()


def merge2d(hist: DataFrame, xlay: DataFrame, ylay: DataFrame) -> DataFrame:
    """Merged grid of count histograms: ix, iy, v (cells that sources touch)."""
    mx = axis_map(axis_bounds(hist, "x"), xlay).select("syn_id", F.col("src_ix").alias("ix"), F.col("b_ix").alias("tx"), F.col("share_src").alias("sx"))
    my = axis_map(axis_bounds(hist, "y"), ylay).select("syn_id", F.col("src_ix").alias("iy"), F.col("b_ix").alias("ty"), F.col("share_src").alias("sy"))
    return hist.join(mx, ["syn_id", "ix"]).join(my, ["syn_id", "iy"]).groupBy(F.col("tx").alias("ix"), F.col("ty").alias("iy")).agg(F.sum(F.col("v") * F.col("sx") * F.col("sy")).alias("v"))


def with_cell_bounds(grid: DataFrame, xlay: DataFrame, ylay: DataFrame) -> DataFrame:
    x = xlay.select(F.col("b_ix").alias("ix"), F.col("lo").alias("xlo"), F.col("hi").alias("xhi"))
    y = ylay.select(F.col("b_ix").alias("iy"), F.col("lo").alias("ylo"), F.col("hi").alias("yhi"))
    return grid.join(x, "ix").join(y, "iy").select("ix", "iy", "xlo", "xhi", "ylo", "yhi", "v")
