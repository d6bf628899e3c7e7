"""SQL names: approx_range, approx_join, approx_groupby and approx_cluster as table functions, canonical_cells, and the error ratio as a function."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from geosyn.functions.quality import error_ratio_np


@udtf(returnType="est double, buckets bigint")
class ApproxRange:
    """Answer of one range over the rows (lo, hi, v) of a merged histogram; a histogram has as many rows as its budget."""

    def __init__(self):
        self.est, self.n = 0.0, 0

    def eval(self, row: Row, lo: float, hi: float) -> None:
        over = min(row["hi"], hi) - max(row["lo"], lo)
        if over > 0:
            self.est += row["v"] * over / (row["hi"] - row["lo"])
            self.n += 1

    def terminate(self) -> Iterator[tuple]:
        yield round(self.est, 4), self.n


@udtf(returnType="est double, cells bigint")
class ApproxJoin:
    """Join size over the rows (side, ix, iy, c, o, h, v) of two merged geometric histograms of one grid; side is 0 or 1."""

    def __init__(self):
        self.sides: tuple[dict, dict] = {}, {}

    def eval(self, row: Row) -> None:
        self.sides[row["side"]][row["ix"], row["iy"]] = row["c"], row["o"], row["h"], row["v"]

    def terminate(self) -> Iterator[tuple]:
        est, n, (left, right) = 0.0, 0, self.sides
        for cell, (c, o, h, v) in left.items():
            if cell in right:
                c2, o2, h2, v2 = right[cell]
                est += (c * o2 + o * c2 + h * v2 + v * h2) / 4
                n += 1
        yield est, n


@udtf(returnType="key string, est_count double, est_sum double, est_avg double, ci_sum double")
class ApproxGroupBy:
    """Count, sum and average of each group from the rows (key, y, w) of a sample. PARTITION BY key deals the groups over tasks."""

    def __init__(self):
        self.groups: dict[str, list[float]] = {}

    def eval(self, row: Row) -> None:
        n, total, var = self.groups.get(row["key"], (0.0, 0.0, 0.0))
        w, y = row["w"], row["y"]
        self.groups[row["key"]] = n + w, total + w * y, var + w * (w - 1) * y * y

    def terminate(self) -> Iterator[tuple]:
        for key, (n, total, var) in self.groups.items():
            yield key, n, total, total / n, 1.96 * var**0.5


@udtf(returnType="c int, x double, y double, w double")
class ApproxCluster:
    """Centres after five rounds from the k heaviest of the rows (x, y, w) of a merged grid, which has as many rows as its budget."""

    def __init__(self):
        self.rows: list[tuple[float, float, float]] = []
        self.k = 1

    def eval(self, row: Row, k: int) -> None:
        self.rows.append((row["x"], row["y"], row["w"]))
        self.k = k

    def terminate(self) -> Iterator[tuple]:
        import numpy as np

        p = np.array(sorted(self.rows, key=lambda r: (-r[2], r[0], r[1]))).reshape(-1, 3)
        centres = p[: self.k, :2].copy()
        for turn in range(6):
            near = ((p[:, None, :2] - centres) ** 2).sum(axis=2).argmin(axis=1)
            for c in range(len(centres)):
                mine = p[near == c]
                if len(mine):
                    centre = (mine[:, :2] * mine[:, 2:]).sum(axis=0) / mine[:, 2].sum()
                    if turn < 5:
                        centres[c] = centre
                    else:
                        yield c, float(centre[0]), float(centre[1]), float(mine[:, 2].sum())


@udtf(returnType="ix int, lo double, hi double")
class CanonicalCells:
    """Adjacent ranges between sorted distinct bounds of an array."""

    def eval(self, bounds: list[float]) -> Iterator[tuple]:
        b = sorted(set(bounds or []))
        for k in range(len(b) - 1):
            yield k, b[k], b[k + 1]


def register(spark: SparkSession) -> None:
    @pandas_udf("double")
    def beta_error_ratio(rho: pd.Series, shape: pd.Series) -> pd.Series:
        return pd.Series(error_ratio_np(np.asarray(rho, float), np.asarray(shape, float)))

    spark.udtf.register("approx_range", ApproxRange)
    spark.udtf.register("approx_join", ApproxJoin)
    spark.udtf.register("approx_groupby", ApproxGroupBy)
    spark.udtf.register("approx_cluster", ApproxCluster)
    spark.udtf.register("canonical_cells", CanonicalCells)
    spark.udf.register("beta_error_ratio", beta_error_ratio)
