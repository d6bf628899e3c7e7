"""Joins on overlap and on nearness in time, as equi-joins on bins or as windows: no nested loops."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _bins(lo: Column, hi: Column, width: float) -> Column:
    return F.sequence(F.floor(lo / width), F.floor(hi / width))


def interval_join(a: DataFrame, b: DataFrame, width: float, a_cols=("lo", "hi"), b_cols=("lo", "hi"), on: tuple[str, ...] = ()) -> DataFrame:
    """Pairs whose closed-open intervals overlap. Columns of ``a`` and ``b`` must differ, but for ``on``.

    Both sides are sent to the bins that they touch; a pair is kept in the bin of the larger start only, so each
    counts once. ``width`` should be near the mean length.
    """
    left = a.withColumn("__bin", F.explode(_bins(F.col(a_cols[0]), F.col(a_cols[1]), width)))
    right = b.withColumn("__bin", F.explode(_bins(F.col(b_cols[0]), F.col(b_cols[1]), width)))
    a0, a1, b0, b1 = F.col(a_cols[0]), F.col(a_cols[1]), F.col(b_cols[0]), F.col(b_cols[1])
    both = left.join(right, ["__bin", *on]).filter((a0 < b1) & (b0 < a1) & (F.col("__bin") == F.floor(F.greatest(a0, b0) / width)))
    return both.drop("__bin")


def box_join(a: DataFrame, b: DataFrame, cell: tuple[float, float]) -> DataFrame:
    """Pairs of boxes that overlap (touching counts). a: a_xlo, ...; b: b_xlo, .... The lower corner of the common part names the one cell that keeps a pair."""
    cw, ch = cell

    def dealt(df: DataFrame, p: str) -> DataFrame:
        return df.withColumn("__cx", F.explode(_bins(F.col(p + "xlo"), F.col(p + "xhi"), cw))).withColumn("__cy", F.explode(_bins(F.col(p + "ylo"), F.col(p + "yhi"), ch)))

    meets = (F.col("a_xlo") <= F.col("b_xhi")) & (F.col("b_xlo") <= F.col("a_xhi")) & (F.col("a_ylo") <= F.col("b_yhi")) & (F.col("b_ylo") <= F.col("a_yhi"))
    mine = (F.col("__cx") == F.floor(F.greatest("a_xlo", "b_xlo") / cw)) & (F.col("__cy") == F.floor(F.greatest("a_ylo", "b_ylo") / ch))
    return dealt(a, "a_").join(dealt(b, "b_"), ["__cx", "__cy"]).filter(meets & mine).drop("__cx", "__cy")


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, value: str) -> DataFrame:
    """For each left row the ``value`` of the last right row with the same ``by`` and ``on`` not later; right rows first on ties."""
    cols = [by, on]
    r = right.select(*cols, F.col(value).alias("__v"), F.lit(0).alias("__side"), *[F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns if c not in cols])
    lf = left.select(*cols, F.lit(None).cast(right.schema[value].dataType).alias("__v"), F.lit(1).alias("__side"), *[c for c in left.columns if c not in cols])
    w = Window.partitionBy(by).orderBy(F.col(on), "__side").rowsBetween(Window.unboundedPreceding, 0)
    out = r.unionByName(lf).withColumn(value, F.last("__v", ignorenulls=True).over(w)).filter("__side = 1")
    return out.select(*left.columns, value)


def running_sum(df: DataFrame, order: str, value: str, out: str, by: tuple[str, ...] = (), slabs: int = 1) -> DataFrame:
    """Prefix sum of ``value`` in ``order`` (unique per ``by``) without one task for all rows.

    Rows are dealt into slabs at approximate quantiles; sums of slabs, one row each, give every slab its carry-in.
    """
    if slabs <= 1:
        w = Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
        return df.withColumn(out, F.sum(value).over(w))
    cuts = sorted(set(df.approxQuantile(order, [k / slabs for k in range(1, slabs)], 0.001)))
    slab = F.lit(0)
    for c in cuts:
        slab = slab + (F.col(order) >= c).cast("int")
    dealt = df.withColumn("__slab", slab)
    sums = dealt.groupBy(*by, "__slab").agg(F.sum(value).alias("__s"))
    carry = sums.withColumn("__carry", F.coalesce(F.sum("__s").over(Window.partitionBy(*by).orderBy("__slab").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))).drop("__s")
    w = Window.partitionBy(*by, "__slab").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return dealt.join(F.broadcast(carry) if not by else carry, [*by, "__slab"]).withColumn(out, F.sum(value).over(w) + F.col("__carry")).drop("__slab", "__carry")
