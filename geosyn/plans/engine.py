"""Three ways to keep a lake's summary current under inserts and queries: lazy, eager, and partial summaries combined on demand."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geosyn import workload as wl
from geosyn.operators.estimate import range_est2d
from geosyn.operators.histogram import hist2d
from geosyn.operators.align import align_uniform
from geosyn.plans.combine import Grid
from geosyn.plans.packed import PackedGrid
from geosyn.storage import fresh_path, stored


class _Engine:
    """insert(points) adds files; query(queries) answers; both may cost."""

    def __init__(self, spark: SparkSession, res: int = 16, domain=wl.DOMAIN):
        self.spark, self.res, self.domain = spark, res, domain
        self.path = fresh_path(spark, "lake")
        self.grid: Grid | None = None
        self.packed: PackedGrid | None = None

    def _save(self, points: DataFrame) -> None:
        points.write.mode("append").parquet(self.path)

    def _build(self, points: DataFrame) -> Grid:
        """One histogram of all points on a fixed uniform grid."""
        x0, x1, y0, y1 = self.domain
        r = self.res
        at = lambda c, lo, hi: F.greatest(F.lit(0), F.least(F.floor((F.col(c) - lo) / ((hi - lo) / r)), F.lit(r - 1))).cast("int")
        cells = points.groupBy(at("x", x0, x1).alias("ix"), at("y", y0, y1).alias("iy")).agg(F.count(F.lit(1)).cast("double").alias("v"))
        return Grid(stored(cells, "grid"), align_uniform(self.spark, x0, x1, r), align_uniform(self.spark, y0, y1, r))

    def current(self) -> PackedGrid:
        """The summary of all files inserted so far, kept in memory until the next insert."""
        if self.packed is None:
            if self.grid is None:
                self.grid = self._make()
            self.packed = self._pack(self.grid)
        return self.packed

    def _pack(self, grid: Grid) -> PackedGrid:
        (x0, x1, y0, y1), r = self.domain, self.res
        return PackedGrid.of_edges(grid.cells, np.linspace(x0, x1, r + 1), np.linspace(y0, y1, r + 1))

    def query(self, queries: DataFrame, quality: bool = False) -> DataFrame:
        """q_id, est from the packed summary; with ``quality`` also the expected error."""
        packed = self.current()
        if quality:
            return range_est2d(self.grid.cells, self.grid.xlay, self.grid.ylay, queries)
        return packed.answer(queries)

    def _stale(self) -> None:
        self.grid = self.packed = None

    def _make(self) -> Grid:
        return self._build(self.spark.read.parquet(self.path))


class LazyEngine(_Engine):
    """Raw data only; the summary is made from all data at the first query after an insert."""

    def insert(self, points: DataFrame) -> None:
        self._save(points)
        self._stale()


class EagerEngine(_Engine):
    """The summary of the whole lake is made again at each insert."""

    def insert(self, points: DataFrame) -> None:
        self._save(points)
        self._stale()
        self.grid = self._build(self.spark.read.parquet(self.path))
        self.current()


class PartialEngine(_Engine):
    """Each insert summarises its own files, on grids of their own; the first query combines all of them, and the result is kept until the next insert."""

    def __init__(self, *args, strategy: str = "data_driven", **more):
        super().__init__(*args, **more)
        self.parts, self.strategy = fresh_path(self.spark, "lake-synopses"), strategy

    def insert(self, points: DataFrame) -> None:
        self._save(points)
        hist2d(points, (self.res, self.res)).write.mode("append").parquet(self.parts)
        self._stale()

    def _make(self) -> Grid:
        """Both axes are aligned in one job, and the cells are merged in one more."""
        from geosyn.plans import grids as gr

        hist = self.spark.read.parquet(self.parts)
        margin = stored(gr.margins(hist), "margins")
        lay = stored(gr.layouts(margin, [self.strategy], [self.res]), "layouts")
        cells = stored(gr.merge_many(hist, margin, lay).select("ix", "iy", "v"), "grid")
        self.edges = {r["dim"]: r["edges"] for r in lay.select("dim", "edges").collect()}  # budget numbers an axis
        return Grid(cells, *(gr.buckets_of(lay.filter(F.col("dim") == d)).select("b_ix", "lo", "hi") for d in "xy"))

    def _pack(self, grid: Grid) -> PackedGrid:
        return PackedGrid.of_edges(grid.cells, self.edges["x"], self.edges["y"])


ENGINES = {"lazy": LazyEngine, "eager": EagerEngine, "partial": PartialEngine}


def run_mixed(spark: SparkSession, sf_dir: str, rounds: int = 3, queries: int = 200, res: int = 16, engines: tuple[str, ...] = tuple(ENGINES), strategy: str = "data_driven") -> DataFrame:
    """engine, round, insert_s, query_s, total (sum of estimates) and answers of every engine; all day files, dealt over the rounds, a batch of files a round."""
    days = stored(wl.pts_events(spark, sf_dir, "day"), "mixed-points")
    names = sorted(r[0] for r in days.select("file_id").distinct().collect())  # a name a day
    size = -(-len(names) // rounds)
    q = stored(wl.q_uniform(spark, queries), "queries")
    out = []
    for name in engines:
        engine = ENGINES[name](spark, res, **({"strategy": strategy} if name == "partial" else {}))
        for r in range(rounds):
            t0 = time.perf_counter()
            engine.insert(days.filter(F.col("file_id").isin(names[r * size : (r + 1) * size])))
            t1 = time.perf_counter()
            got = engine.query(q).agg(F.count(F.lit(1)), F.sum("est")).first()
            out.append((name, r, got[0], round(got[1] or 0.0, 2), t1 - t0, time.perf_counter() - t1))
    return spark.createDataFrame(out, "engine string, round int, answers long, total double, insert_s double, query_s double")


def speedup(mixed: DataFrame) -> DataFrame:
    """engine, total_s, speedup: how many times the partial engine's time each system takes over all rounds."""
    total = mixed.groupBy("engine").agg(F.sum(F.col("insert_s") + F.col("query_s")).alias("total_s"))
    own = total.filter("engine = 'partial'").select(F.col("total_s").alias("own_s"))  # one row
    return total.join(F.broadcast(own)).select("engine", "total_s", (F.col("total_s") / F.col("own_s")).alias("speedup"))
