"""Answers from merged summaries, each with an attached quality."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosyn.functions.quality import EPS, K, error_ratio, shapes
from geosyn.operators.rangejoin import interval_join


def range_est(merged: DataFrame, queries: DataFrame, k: float = K, eps: float = EPS) -> DataFrame:
    """1D range counts: q_id, est, err. merged: b_ix, lo, hi, v; queries: q_id, lo, hi.

    A bucket's share of an answer is its density times the overlap; the error is that of the beta model, weighted by overlap.
    """
    shape = shapes(merged.withColumn("syn_id", F.lit("m")), k, eps).first()
    beta = shape["shape"] if shape else 1.0
    width = merged.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0] or 1.0
    q = queries.select("q_id", F.col("lo").alias("q_lo"), F.col("hi").alias("q_hi"))
    met = interval_join(merged, q, width, ("lo", "hi"), ("q_lo", "q_hi"))
    over = F.least("hi", "q_hi") - F.greatest("lo", "q_lo")
    rho = over / (F.col("hi") - F.col("lo"))
    per = met.select("q_id", over.alias("o"), (F.col("v") * rho).alias("part"), error_ratio(rho, F.lit(beta)).alias("r"))
    got = per.groupBy("q_id").agg(F.sum("part").alias("est"), (F.sum(F.col("o") * F.col("r")) / F.sum("o")).alias("err"))
    return queries.select("q_id").join(got, "q_id", "left").select("q_id", F.coalesce("est", F.lit(0.0)).alias("est"), F.coalesce("err", F.lit(0.0)).alias("err"))


def _axis_hits(layout: DataFrame, queries: DataFrame, dim: str, out: str) -> DataFrame:
    width = layout.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0] or 1.0
    q = queries.select("q_id", F.col(dim + "lo").alias("q_lo"), F.col(dim + "hi").alias("q_hi"))
    met = interval_join(layout, q, width, ("lo", "hi"), ("q_lo", "q_hi"))
    over = F.least("hi", "q_hi") - F.greatest("lo", "q_lo")
    return met.select("q_id", F.col("b_ix").alias("i" + dim), (over / (F.col("hi") - F.col("lo"))).alias(out), over.alias("l" + dim))


def range_est2d(grid: DataFrame, xlay: DataFrame, ylay: DataFrame, queries: DataFrame, k: float = K, eps: float = EPS) -> DataFrame:
    """2D range counts: q_id, est, err, through two axis maps and one equi-join on cells. Cells that a query holds whole add no error."""
    from geosyn.operators.reshape import with_cell_bounds

    shape = shapes(with_cell_bounds(grid, xlay, ylay).withColumn("syn_id", F.lit("m")), k, eps).first()
    beta = shape["shape"] if shape else 1.0
    hits = _axis_hits(xlay, queries, "x", "sx").join(_axis_hits(ylay, queries, "y", "sy"), "q_id").join(grid, ["ix", "iy"])
    rho, area = F.col("sx") * F.col("sy"), F.col("lx") * F.col("ly")
    per = hits.select("q_id", (F.col("v") * rho).alias("part"), area.alias("o"), error_ratio(rho, F.lit(beta)).alias("r"))
    got = per.groupBy("q_id").agg(F.sum("part").alias("est"), (F.sum(F.col("o") * F.col("r")) / F.sum("o")).alias("err"))
    return queries.select("q_id").join(got, "q_id", "left").select("q_id", F.coalesce("est", F.lit(0.0)).alias("est"), F.coalesce("err", F.lit(0.0)).alias("err"))


def range_est_sat(grid: DataFrame, xlay: DataFrame, ylay: DataFrame, queries: DataFrame) -> DataFrame:
    """2D range counts from a summed-area table: sixteen weighted look-ups a query and no join on ranges. q_id, est."""
    from pyspark.sql import Window

    nx, ny = xlay.count(), ylay.count()  # budgets
    xe = [r[0] for r in xlay.orderBy("b_ix").select("lo").collect()] + [xlay.agg(F.max("hi")).first()[0]]
    ye = [r[0] for r in ylay.orderBy("b_ix").select("lo").collect()] + [ylay.agg(F.max("hi")).first()[0]]
    spark = grid.sparkSession
    full = spark.range(nx).select(F.col("id").cast("int").alias("ix"), F.explode(F.sequence(F.lit(0), F.lit(ny - 1))).alias("iy")).join(grid.select("ix", "iy", "v"), ["ix", "iy"], "left").na.fill(0.0, ["v"])
    rows = full.withColumn("row", F.sum("v").over(Window.partitionBy("ix").orderBy("iy").rowsBetween(Window.unboundedPreceding, 0)))
    sat = rows.withColumn("cum", F.sum("row").over(Window.partitionBy("iy").orderBy("ix").rowsBetween(Window.unboundedPreceding, 0))).select((F.col("ix") + 1).alias("i"), (F.col("iy") + 1).alias("j"), "cum")

    def spot(c, edges):
        """(index, fraction) of a coordinate among the edges of an axis."""
        e = F.array(*[F.lit(float(x)) for x in edges])
        at = F.greatest(F.lit(0), F.least(F.size(F.filter(e, lambda b: b <= c)) - 1, F.lit(len(edges) - 2)))
        frac = (c - e[at]) / (e[at + 1] - e[at])
        return at, F.greatest(F.lit(0.0), F.least(F.lit(1.0), frac))

    ends = queries.select("q_id", *[v.alias(n) for c, e in (("xlo", xe), ("xhi", xe), ("ylo", ye), ("yhi", ye)) for v, n in zip(spot(F.col(c), e), ("i_" + c, "f_" + c))])
    corner = []
    for xs, sx in (("xhi", 1), ("xlo", -1)):
        for ys, sy in (("yhi", 1), ("ylo", -1)):
            for di in (0, 1):
                for dj in (0, 1):
                    wx, wy = (F.col("f_" + c) if step else 1 - F.col("f_" + c) for c, step in ((xs, di), (ys, dj)))
                    corner.append(F.struct((F.col("i_" + xs) + di).cast("int").alias("i"), (F.col("i_" + ys) + dj).cast("int").alias("j"), (F.lit(float(sx * sy)) * wx * wy).alias("w")))
    looks = ends.select("q_id", F.explode(F.array(*corner)).alias("c")).select("q_id", "c.i", "c.j", "c.w")
    got = looks.join(sat, ["i", "j"], "left").groupBy("q_id").agg(F.sum(F.col("w") * F.coalesce("cum", F.lit(0.0))).alias("est"))
    return got


def range_exact(points: DataFrame, queries: DataFrame, dims=("x", "y"), bins: int = 64) -> DataFrame:
    """Exact counts: q_id, exact. Points and queries meet in bins of the first axis; a point lies in one bin."""
    lo, hi = points.agg(F.min(dims[0]), F.max(dims[0])).first()
    if lo is None:
        return queries.select("q_id", F.lit(0).cast("long").alias("exact"))
    width = ((hi - lo) or 1.0) / bins
    first = (lambda s: dims[0] + s) if dims[0] + "lo" in queries.columns else (lambda s: s)
    q = queries.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(first("lo")) / width), F.floor(F.col(first("hi")) / width))))
    p = points.select(*dims, F.floor(F.col(dims[0]) / width).alias("__bin"))
    inside = F.lit(True)
    for d in dims:
        a, b = (d + "lo", d + "hi") if d + "lo" in queries.columns else ("lo", "hi")
        inside = inside & (F.col(d) >= F.col(a)) & (F.col(d) < F.col(b))
    got = p.join(q, "__bin").filter(inside).groupBy("q_id").agg(F.count(F.lit(1)).alias("exact"))
    return queries.select("q_id").join(got, "q_id", "left").select("q_id", F.coalesce("exact", F.lit(0)).cast("long").alias("exact"))


def unmerged_search(hist: DataFrame, queries: DataFrame) -> DataFrame:
    """1D range counts from the per-file histograms that a query can meet: q_id, est, files read. The range index prunes first."""
    index = hist.groupBy("syn_id").agg(F.min("lo").alias("f_lo"), F.max("hi").alias("f_hi"))
    met = candidates(index, queries)
    width = hist.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0] or 1.0
    q = met.select("syn_id", "q_id", F.col("lo").alias("q_lo"), F.col("hi").alias("q_hi"))
    both = interval_join(hist, q, width, ("lo", "hi"), ("q_lo", "q_hi"), on=("syn_id",))
    over = F.least("hi", "q_hi") - F.greatest("lo", "q_lo")
    got = both.groupBy("q_id").agg(F.sum(F.col("v") * over / (F.col("hi") - F.col("lo"))).alias("est"), F.count_distinct("syn_id").alias("files"))
    return queries.select("q_id").join(got, "q_id", "left").select("q_id", F.coalesce("est", F.lit(0.0)).alias("est"), F.coalesce("files", F.lit(0)).cast("long").alias("files"))


def candidates(index: DataFrame, queries: DataFrame) -> DataFrame:
    """Summaries whose range meets a query: the index's columns beside q_id, lo, hi."""
    width = index.agg(F.avg(F.col("f_hi") - F.col("f_lo"))).first()[0] or 1.0
    return interval_join(index, queries.select("q_id", "lo", "hi"), width, ("f_lo", "f_hi"), ("lo", "hi"))


# --- samples ------------------------------------------------------------------------------------------------


def range_est_sample(sample: DataFrame, queries: DataFrame, z: float = 1.96) -> DataFrame:
    """1D range counts from a sample (stratum, n, big_n, y): q_id, est, ci. Hits are found in bins, then summed per stratum."""
    lo, hi = sample.agg(F.min("y"), F.max("y")).first()
    width = (((hi or 0.0) - (lo or 0.0)) or 1.0) / 64
    q = queries.withColumn("__bin", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    hits = sample.withColumn("__bin", F.floor(F.col("y") / width)).join(q, "__bin").filter((F.col("y") >= F.col("lo")) & (F.col("y") < F.col("hi")))
    per = hits.groupBy("q_id", "stratum").agg(F.count(F.lit(1)).alias("h"), F.first("n").alias("n"), F.first("big_n").alias("big_n"))
    p = F.col("h") / F.col("n")
    var = F.col("big_n") * F.col("big_n") * (1 - F.col("n") / F.col("big_n")) * p * (1 - p) / F.greatest(F.col("n") - 1, F.lit(1))
    got = per.select("q_id", (F.col("big_n") * p).alias("e"), var.alias("var")).groupBy("q_id").agg(F.sum("e").alias("est"), (z * F.sqrt(F.sum("var"))).alias("ci"))
    return queries.select("q_id").join(got, "q_id", "left").select("q_id", F.coalesce("est", F.lit(0.0)).alias("est"), F.coalesce("ci", F.lit(0.0)).alias("ci"))


def groupby_est(sample: DataFrame, keys: list[str], value: str, z: float = 1.96) -> DataFrame:
    """Count, sum, average per group from weighted rows (w), with an interval for the sum."""
    g = sample.groupBy(*keys).agg(F.sum("w").alias("est_count"), F.sum(F.col("w") * F.col(value)).alias("est_sum"), (z * F.sqrt(F.sum(F.col("w") * (F.col("w") - 1) * F.col(value) * F.col(value)))).alias("ci_sum"))
    return g.select(*keys, "est_count", "est_sum", (F.col("est_sum") / F.col("est_count")).alias("est_avg"), "ci_sum")


def equijoin_est(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """Join size from two weighted samples. Independent samples: product of weights. Samples drawn by a hash of the key (weights of one rate): the smaller."""
    pairs = a.select(key, F.col("w").alias("wa")).join(b.select(key, F.col("w").alias("wb")), key)
    return pairs.agg(F.coalesce(F.sum(F.col("wa") * F.col("wb")), F.lit(0.0)).alias("est_independent"), F.coalesce(F.sum(F.least("wa", "wb")), F.lit(0.0)).alias("est_correlated"))


# --- clustering ----------------------------------------------------------------------------------------------


def lloyd_step(points: DataFrame, centres: list[tuple[float, float]]) -> DataFrame:
    """One round over weighted points (x, y, w): c, x, y, w. The centres are k literals."""
    dist = F.array(*[F.pow(F.col("x") - cx, 2.0) + F.pow(F.col("y") - cy, 2.0) for cx, cy in centres])
    near = F.array_position(dist, F.array_min(dist)).cast("int") - 1
    tot = points.select("x", "y", "w", near.alias("c")).groupBy("c").agg(F.sum("w").alias("w"), F.sum(F.col("w") * F.col("x")).alias("sx"), F.sum(F.col("w") * F.col("y")).alias("sy"))
    return tot.select("c", (F.col("sx") / F.col("w")).alias("x"), (F.col("sy") / F.col("w")).alias("y"), "w")


def cluster_est(points: DataFrame, k: int, rounds: int = 5) -> DataFrame:
    """Centres of weighted points (x, y, w) from the k heaviest as seeds. Each round is one small aggregate; k rows come to the driver."""
    seeds = points.orderBy(F.desc("w"), "x", "y").limit(k).select("x", "y").collect()
    centres = [(r[0], r[1]) for r in seeds]
    for _ in range(rounds):
        got = {r["c"]: (r["x"], r["y"]) for r in lloyd_step(points, centres).collect()}
        centres = [got.get(i, c) for i, c in enumerate(centres)]
    return lloyd_step(points, centres)
