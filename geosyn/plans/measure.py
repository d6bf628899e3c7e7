"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def relative_error(est: str = "est", exact: str = "exact", zero_policy: str = "one") -> Column:
    """|est - exact| / exact; where exact is 0: over 1 (``one``), left out (``skip``), or (|est - exact|) / (exact + 1) for all (``smooth``)."""
    gap = F.abs(F.col(est) - F.col(exact))
    if zero_policy == "skip":
        return F.when(F.col(exact) != 0, gap / F.col(exact))
    if zero_policy == "smooth":
        return gap / (F.col(exact) + 1)
    return gap / F.greatest(F.col(exact), F.lit(1))


def accuracy(answers: DataFrame, zero_policy: str = "one", by: tuple[str, ...] = ()) -> DataFrame:
    """are, abs, n_zero over answers(q_id, est, exact)."""
    aggs = [F.avg(relative_error(zero_policy=zero_policy)).alias("are"), F.avg(F.abs(F.col("est") - F.col("exact"))).alias("abs"), F.count_if(F.col("exact") == 0).alias("n_zero")]
    return answers.groupBy(*by).agg(*aggs) if by else answers.agg(*aggs)


def hist_abs(merged: DataFrame, exact: DataFrame) -> DataFrame:
    """Mean absolute error of merged buckets against a recount on the same buckets: abs."""
    e = exact.select("b_ix", F.col("v").alias("exact"))
    return merged.join(e, "b_ix", "left").agg(F.avg(F.abs(F.col("v") - F.coalesce("exact", F.lit(0)))).alias("abs"))


def calibration(answers: DataFrame, bins: int = 10) -> DataFrame:
    """Observed relative error by decile of predicted error: decile, n, predicted, observed. Deciles by exact rank of (err, q_id)."""
    from pyspark.sql import Window

    tile = F.ntile(bins).over(Window.orderBy("err", "q_id"))  # answers of a stated query set
    return answers.select(tile.alias("decile"), "err", relative_error().alias("obs")).groupBy("decile").agg(F.count(F.lit(1)).alias("n"), F.avg("err").alias("predicted"), F.avg("obs").alias("observed"))


def overhead(seconds_with: float, seconds_without: float) -> float:
    return (seconds_with - seconds_without) / seconds_without


def timed(run: Callable[[], object]) -> float:
    began = time.perf_counter()
    run()
    return time.perf_counter() - began


def latency(answer: Callable[[], DataFrame], queries: int, cold: bool = True) -> dict[str, float]:
    """Milliseconds a query of a batch, first and again."""
    out = {}
    if cold:
        out["cold_ms"] = 1e3 * timed(lambda: answer().collect()) / max(1, queries)
    out["warm_ms"] = 1e3 * timed(lambda: answer().collect()) / max(1, queries)
    return out


def synopsis_bytes(cells: int, kind: str = "count") -> int:
    """Space at 8 bytes a number: four numbers in a geometric cell."""
    return 8 * cells * (4 if kind == "geometric" else 1)
