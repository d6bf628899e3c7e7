"""Samples that merge: bottom-k of a keyed hash, uniform or per stratum."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def priority(key: Column | str, seed: int = 0) -> Column:
    """Arithmetic hash below 2**32 that SQL engines share (Knuth's multiplier is a fixed value)."""
    key = F.col(key) if isinstance(key, str) else key
    return F.pmod((key + seed) * F.lit(2654435761), F.lit(4294967296))


def bottom_k(df: DataFrame, by: list[str], size: int, key: str = "id", seed: int = 0, ties: tuple[str, ...] = ()) -> DataFrame:
    """The ``size`` rows of smallest priority per group, with n (kept), big_n (all) and weight w.

    Group sizes and thresholds come from the same sort of narrow rows; ties go by the key, then by ``ties``.
    """
    rows = df.withColumn("prio", priority(key, seed))
    w = Window.partitionBy(*by).orderBy("prio", key, *ties)
    sizes = rows.groupBy(*by).agg(F.count(F.lit(1)).alias("big_n"))
    kept = rows.withColumn("rn", F.row_number().over(w)).filter(F.col("rn") <= size).drop("rn")
    out = kept.join(sizes, by).withColumn("n", F.least(F.lit(size), F.col("big_n")))
    return out.withColumn("w", F.col("big_n") / F.col("n"))


def uniform_sample(points: DataFrame, size: int, seed: int = 0) -> DataFrame:
    return bottom_k(points, ["file_id"], size, "id", seed).withColumn("stratum", F.col("file_id"))


def stratified_sample(points: DataFrame, strata: str, per_stratum: int, seed: int = 0, ties: tuple[str, ...] = ()) -> DataFrame:
    return bottom_k(points, ["file_id", strata], per_stratum, "id", seed, ties)


def bernoulli(points: DataFrame, ratio: float, seed: int = 0) -> DataFrame:
    """Rows whose priority lies below the ratio: a repeatable Bernoulli sample; equal ratios merge by union."""
    return points.withColumn("prio", priority("id", seed)).filter(F.col("prio") < int(ratio * 4294967296)).withColumn("w", F.lit(1.0 / ratio))


def combine_samples(samples: DataFrame, size: int) -> DataFrame:
    """Bottom-k samples under one hash → a bottom-k sample of the union: cut at the smallest priority that every file still covers."""
    whole = samples.groupBy("file_id").agg(F.max("prio").alias("top"), F.first("n").alias("n"), F.first("big_n").alias("big_n"))
    limit = whole.agg(F.min(F.when(F.col("n") < F.col("big_n"), F.col("top"))).alias("cap"), F.sum("big_n").alias("all_n")).first()
    kept = samples if limit["cap"] is None else samples.filter(F.col("prio") <= limit["cap"])
    kept = kept.orderBy("prio", "id").limit(size)
    n = kept.count()
    return kept.drop("w", "n", "big_n", "stratum").withColumn("w", F.lit((limit["all_n"] or 0) / max(1, n)))
