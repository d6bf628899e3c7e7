"""The whole combination: align, reshape, merge, with a report of what it cost in accuracy."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosyn.functions.quality import EPS, K
from geosyn.operators import align as al
from geosyn.operators.align import align
from geosyn.operators.rangejoin import interval_join
from geosyn.operators.reshape import merge, merge2d, reshape_counts
from geosyn.storage import stored


@dataclass
class Merged:
    """A merged histogram (b_ix, lo, hi, v) and the layout it has."""

    hist: DataFrame
    layout: DataFrame

    def report(self, sources: DataFrame, weight: float = 0.5) -> DataFrame:
        """m, x, y, objective: the loss of accuracy that goes with the kept size."""
        from geosyn.operators.align import objective_parts

        parts = objective_parts(self.layout, sources, weight)
        return parts.select(F.lit(self.layout.count()).alias("m"), "x", "y", "objective")


def combine(hist: DataFrame, m: int | float, strategy: str = "data_driven", **options) -> Merged:
    layout = align(hist, m, strategy, **options)
    if strategy not in ("uniform", "random"):
        layout = stored(layout, "layout")  # m rows; the greedy loop does not run twice
    return Merged(merge(reshape_counts(hist, layout), layout), layout)


def as_source(merged: DataFrame, name: str) -> DataFrame:
    return merged.select(F.lit(name).alias("syn_id"), F.col("b_ix").alias("ix"), "lo", "hi", "v")


def align_groups(hist: DataFrame, m: int, strategy: str = "data_driven", k: float = K, eps: float = EPS, weight: float | None = None, **options) -> DataFrame:
    """g, b_ix, lo, hi: a layout of m buckets for each group of files; hist: g, syn_id, ix, lo, hi, v. One job, a task a group; a group's size is the caller's fan-in."""
    from geosyn.functions.quality import shapes

    rated = hist.join(shapes(hist, k, eps), "syn_id").select("g", "lo", "hi", (F.col("v") / (F.col("hi") - F.col("lo"))).alias("d"), "shape")
    use = al.STRATEGIES.get(strategy, 0.5) if weight is None else weight

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        lo, hi, d, shape = (frame[c].to_numpy(float) for c in ("lo", "hi", "d", "shape"))
        e = np.unique(np.concatenate([lo, hi]))
        if strategy == "uniform":
            w = (e[-1] - e[0]) / m
            e = np.array([e[0], *(e[0] + j * w for j in range(1, m)), e[-1]])
        elif m < len(e) - 1:
            step = np.zeros(len(e))
            np.add.at(step, np.searchsorted(e, lo), d)
            np.add.at(step, np.searchsorted(e, hi), -d)
            goal = al.SquaredError(e, np.maximum(np.cumsum(step)[:-1], 0)) if strategy == "voptimal" else al.DataDriven(lo, hi, d, shape, use, **options)
            e = e[al.greedy_merge(e, m, goal)]
        return pd.DataFrame({"g": frame["g"].iloc[0], "b_ix": np.arange(len(e) - 1, dtype=np.int32), "lo": e[:-1], "hi": e[1:]})

    return rated.groupBy("g").applyInPandas(run, "g int, b_ix int, lo double, hi double")


def merge_groups(hist: DataFrame, layout: DataFrame) -> DataFrame:
    """g, b_ix, lo, hi, v: every group's files reshaped into its layout and merged there."""
    width = hist.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0] or 1.0
    src = hist.select("g", "v", F.col("lo").alias("s_lo"), F.col("hi").alias("s_hi"))
    met = interval_join(layout, src, width, ("lo", "hi"), ("s_lo", "s_hi"), on=("g",))
    part = F.col("v") * ((F.least("hi", "s_hi") - F.greatest("lo", "s_lo")) / (F.col("s_hi") - F.col("s_lo")))
    sums = met.groupBy("g", "b_ix").agg(F.sum(part).alias("v"))
    return layout.join(sums, ["g", "b_ix"], "left").select("g", "b_ix", "lo", "hi", F.coalesce("v", F.lit(0.0)).alias("v"))


def combine_tree(hist: DataFrame, m: int, strategy: str = "data_driven", fan_in: int = 1000, **options) -> Merged:
    """Combination of many files level by level: groups of about ``fan_in`` files, dealt by a hash of their name, become merged histograms of size m,
    which are sources again. A level is one job over all its groups.

    Size stays m at every level; losses add up and are reported by :meth:`Merged.report`.
    """
    count, level = hist.select("syn_id").distinct().count(), 0
    while count > fan_in:
        groups = -(-count // fan_in)
        dealt = stored(hist.withColumn("g", F.pmod(F.conv(F.substring(F.md5(F.col("syn_id").cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(groups)).cast("int")), "tree-dealt")
        layout = stored(align_groups(dealt, m, strategy, **options), "tree-layouts")
        name = F.concat(F.lit(f"level{level}-"), F.col("g"))
        hist = stored(merge_groups(dealt, layout).select(name.alias("syn_id"), F.col("b_ix").alias("ix"), "lo", "hi", "v"), "tree")
        count, level = hist.select("syn_id").distinct().count(), level + 1
        if groups <= 1:
            break
    return combine(hist, m, strategy, **options)


@dataclass
class Grid:
    cells: DataFrame
    xlay: DataFrame
    ylay: DataFrame


def combine2d(hist: DataFrame, m: int | tuple[int, int], strategy: str = "data_driven", **options) -> Grid:
    """Each axis is aligned on its marginals; the layout is the product of both.

    Training queries (q_id, xlo, xhi, ylo, yhi) train each axis by their ends on it.
    """
    from geosyn.operators.histogram import marginal

    train = options.pop("queries", None)
    per_axis = lambda d: {} if train is None else {"queries": train.select(F.col(d + "lo").alias("lo"), F.col(d + "hi").alias("hi"))}
    mx, my = m if isinstance(m, tuple) else (max(1, int(m**0.5)),) * 2
    xl, yl = (align(marginal(hist, d), n, strategy, **options, **per_axis(d)) for d, n in (("x", mx), ("y", my)))
    if strategy not in ("uniform", "random"):
        xl, yl = stored(xl, "layout-x"), stored(yl, "layout-y")
    return Grid(merge2d(hist, xl, yl), xl, yl)
