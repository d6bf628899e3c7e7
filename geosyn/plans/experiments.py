"""Experiment workloads: accuracy by merging rate and layout, ingest overhead by summary type, join latency."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geosyn import workload as wl
from geosyn.operators import align as al
from geosyn.operators import estimate as es
from geosyn.operators import geometric as ge
from geosyn.operators import histogram as hi
from geosyn.operators import reshape as re_
from geosyn.plans import measure as me
from geosyn.plans.packed import PackedGeom
from geosyn.storage import fresh_path, stored


def accuracy_by_rate(hist: DataFrame, points: DataFrame, queries: DataFrame, strategies: list[str], rates: list[float], training: DataFrame | None = None, runs: int = 10, **options) -> DataFrame:
    """strategy, pct, m, are, abs, n_zero of 1D range queries. ``random`` is the mean of ``runs`` seeds; ``unmerged`` does not depend on the rate."""
    hist, queries = stored(hist, "exp-hist"), stored(queries, "exp-queries")
    exact = stored(es.range_exact(points, queries, ("y",)), "exp-exact")
    n = hist.select(F.explode(F.array("lo", "hi")).alias("b")).distinct().count() - 1
    out = None

    def add(name: str, rate: float, m: int, answers: DataFrame) -> None:
        nonlocal out
        row = me.accuracy(answers.join(exact, "q_id")).select(F.lit(name).alias("strategy"), F.lit(round(rate * 100)).alias("pct"), F.lit(m).alias("m"), "are", "abs", "n_zero")
        out = row if out is None else out.unionByName(row)

    for name in strategies:
        for rate in rates:
            m = al.merging_budget(n, rate)
            if name == "unmerged":
                add(name, rate, n, es.unmerged_search(hist, queries).drop("files"))
                continue
            seeds = range(runs) if name == "random" else (0,)
            answers = None
            for seed in seeds:
                lay = al.align(hist, m, name, queries=training if name == "query_driven" else None, seed=seed, **options)
                if name not in ("uniform", "random"):
                    lay = stored(lay, "exp-layout")
                a = _answers(hist, lay, queries).select(F.lit(seed).alias("seed"), "q_id", "est")
                answers = a if answers is None else answers.unionByName(a)
            add(name, rate, m, answers)
    return out


def _answers(hist: DataFrame, layout: DataFrame, queries: DataFrame) -> DataFrame:
    """q_id, est without the error part."""
    from geosyn.operators.rangejoin import interval_join

    merged = re_.merge(re_.reshape_counts(hist, layout), layout)
    width = layout.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0]
    q = queries.select("q_id", F.col("lo").alias("q_lo"), F.col("hi").alias("q_hi"))
    met = interval_join(merged, q, width, ("lo", "hi"), ("q_lo", "q_hi"))
    over = F.least("hi", "q_hi") - F.greatest("lo", "q_lo")
    got = met.groupBy("q_id").agg(F.sum(F.col("v") * over / (F.col("hi") - F.col("lo"))).alias("est"))
    return queries.select("q_id").join(got, "q_id", "left").na.fill(0.0, ["est"])


def ingest_overhead(spark: SparkSession, points: DataFrame, boxes: DataFrame, res: int = 128, levels: int = 8, instances: int = 8) -> DataFrame:
    """kind, bytes, overhead_pct: writing the raw files alone against writing them and one kind of summary."""
    from geosyn.operators import sample as sa
    from geosyn.operators import sketch as sk
    from geosyn.operators import wavelet as wv

    points, boxes = stored(points, "raw-points"), stored(boxes, "raw-boxes")
    domain = (0.0, 740.0, 0.0, 540.0)
    kinds = {
        "count_2d": (points, lambda: hi.hist2d(points, (res, res))),
        "wavelet_2d": (points, lambda: wv.build_wavelet(hi.hist2d(points, (res, res)), (res, res), res * res)),
        "geometric": (boxes, lambda: ge.geom_hist(boxes, domain, (res, res))),
        "sketch": (boxes, lambda: sk.sketch(boxes, domain, levels, instances)),
        "sample": (points, lambda: sa.uniform_sample(points, max(1, res * res // 16))),
    }
    rows = []
    for kind, (raw, build) in kinds.items():
        began = time.perf_counter()
        raw.write.parquet(fresh_path(spark, "load"))
        plain = time.perf_counter() - began
        began = time.perf_counter()
        raw.write.parquet(fresh_path(spark, "load"))
        path = fresh_path(spark, "load-" + kind)
        build().write.parquet(path)
        both = time.perf_counter() - began
        cells = spark.read.parquet(path).count()
        rows.append((kind, me.synopsis_bytes(cells, kind), 100 * me.overhead(both, plain)))
    return spark.createDataFrame(rows, "kind string, bytes long, overhead_pct double")


def spatial_join_latency(spark: SparkSession, sf_dir: str, resolutions=(64, 128, 256), regions: int = 5, repeats: int = 20) -> DataFrame:
    """res, pairs, est, exact, rel_err, warm_ms: join size over all pairs of ``regions`` combined geometric histograms a side, from packed summaries in memory."""
    domain = (0.0, 740.0, 0.0, 540.0)
    a, b = (stored(wl.rect_dwell(spark, sf_dir, t), "join-boxes") for t in ("click", "view"))
    exact = ge.join_exact(a, b, (8.0, 30.0)).first()[0]
    rows = []
    for r in resolutions:
        ga, gb = (PackedGeom.of(ge.combine_geom(ge.geom_hist(x, domain, (r, r)), ge.covered_ranges(x), domain, r, regions), r) for x in (a, b))
        sizes = ga.join_sizes(gb)
        ms = 1e3 * me.timed(lambda: [ga.join_sizes(gb) for _ in range(repeats)]) / repeats
        rows.append((r, int(sizes.size), float(sizes.sum()), exact, abs(float(sizes.sum()) - exact) / max(1, exact), ms))
    return spark.createDataFrame(rows, "res int, pairs int, est double, exact long, rel_err double, warm_ms double")


def loading_by_files(spark: SparkSession, points_of, counts=(1089, 2182, 3253, 4385), res: int = 128) -> DataFrame:
    """files, cells, plain_s, with_s, overhead_pct: loading a lake of so many files with and without 2D counts. points_of(n) gives the points dealt into n files."""
    rows = []
    for n in counts:
        points = stored(points_of(n), "loading-points")
        plain = me.timed(lambda: points.write.parquet(fresh_path(spark, "load")))
        path = fresh_path(spark, "load-synopses")

        def both() -> None:
            points.write.parquet(fresh_path(spark, "load"))
            hi.hist2d(points, (res, res)).write.parquet(path)

        with_s = me.timed(both)
        rows.append((n, spark.read.parquet(path).count(), plain, with_s, 100 * me.overhead(with_s, plain)))
    return spark.createDataFrame(rows, "files int, cells long, plain_s double, with_s double, overhead_pct double")
