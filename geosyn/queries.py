"""The driver's queries: one for each method, variant, baseline, measure and workload."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from geosyn import workload as wl
from geosyn.functions import quality as qu
from geosyn.operators import align as al
from geosyn.operators import estimate as es
from geosyn.operators import geometric as ge
from geosyn.operators import histogram as hi
from geosyn.operators import rangejoin as rj
from geosyn.operators import reshape as re_
from geosyn.operators import sample as sa
from geosyn.operators import sketch as sk
from geosyn.operators import wavelet as wv
from geosyn.plans import measure as me

Spark = SparkSession
BOX = (0.0, 740.0, 0.0, 540.0)


def rounded(df: DataFrame, places: int = 4) -> DataFrame:
    """Doubles to four places, without a negative zero."""
    return df.select(*[(F.round(c, places) + F.lit(0.0)).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def _hist(spark: Spark, d: str, files: int | str = 8, buckets: int = 16) -> DataFrame:
    return hi.hist1d(wl.pts_events(spark, d, files), "y", buckets)


def _ext(spark: Spark, d: str) -> tuple[float, float]:
    return wl.pts_events(spark, d).agg(F.min("y"), F.max("y")).first()


def _qy(spark: Spark, count: int = 200) -> DataFrame:
    return wl.axis(wl.q_uniform(spark, count), "y")


def _merged(spark: Spark, d: str, m: int = 24) -> DataFrame:
    h = _hist(spark, d)
    lay = al.align(h, m, "uniform")
    return re_.merge(re_.reshape_counts(h, lay), lay)


# --- construction ---------------------------------------------------------------------------------------------


def file_extents_day(s: Spark, d: str) -> DataFrame:
    return rounded(hi.file_extents(wl.pts_events(s, d, "day")))


def file_extents_hash(s: Spark, d: str) -> DataFrame:
    return rounded(hi.file_extents(wl.pts_events(s, d, 20)))


def hist1d_width(s: Spark, d: str) -> DataFrame:
    return rounded(_hist(s, d))


def hist1d_depth(s: Spark, d: str) -> DataFrame:
    return rounded(hi.hist1d_depth(wl.pts_events(s, d, 8), "y", 16), 8)


def hist1d_fixed(s: Spark, d: str) -> DataFrame:
    return rounded(hi.hist1d(wl.pts_events(s, d, "type"), "y", 25, (0.0, 500.0)))


def hist2d_grid(s: Spark, d: str) -> DataFrame:
    return rounded(hi.hist2d(wl.pts_events(s, d, 8), (16, 16)))


def hist2d_lineitem(s: Spark, d: str) -> DataFrame:
    return rounded(hi.hist2d(wl.pts_lineitem(s, d, 20), (32, 32)), 8)


def density_1d(s: Spark, d: str) -> DataFrame:
    return rounded(qu.with_density(_hist(s, d)).select("syn_id", "ix", "d"))


def density_2d(s: Spark, d: str) -> DataFrame:
    return rounded(qu.with_density(hi.hist2d(wl.pts_events(s, d, 8), (8, 8))).select("syn_id", "ix", "iy", "d"))


def hist_totals(s: Spark, d: str) -> DataFrame:
    a = hi.file_extents(wl.pts_events(s, d, 8)).select(F.col("file_id").alias("syn_id"), "n_items")
    return _hist(s, d).groupBy("syn_id").agg(F.sum("v").alias("total")).join(a, "syn_id")


# --- quality ---------------------------------------------------------------------------------------------------


def skewness_mad(s: Spark, d: str) -> DataFrame:
    return rounded(qu.skewness(_hist(s, d)))


def skewness_mean_abs(s: Spark, d: str) -> DataFrame:
    return rounded(qu.skewness(_hist(s, d), "mean_abs"))


def skewness_nonempty(s: Spark, d: str) -> DataFrame:
    return rounded(qu.skewness(_hist(s, d, "type", 32), "mad_nonempty"))


def skewness_2d(s: Spark, d: str) -> DataFrame:
    return rounded(qu.skewness(hi.hist2d(wl.pts_events(s, d, 8), (8, 8))))


def beta_shape(s: Spark, d: str) -> DataFrame:
    return rounded(qu.shapes(_hist(s, d), kind="mean_abs"))


def error_ratio(s: Spark, d: str) -> DataFrame:
    """Error for ten overlap shares under the shape of each file's histogram."""
    shares = F.explode(F.array(*[F.lit(k / 10.0) for k in range(1, 11)]))
    grid = qu.shapes(_hist(s, d), 1.0, 1e-2, "mean_abs").select("syn_id", "shape", shares.alias("rho"))
    return rounded(grid.select("syn_id", "rho", "shape", qu.error_ratio("rho", "shape").alias("r")))


def error_ratio_sensitivity(s: Spark, d: str) -> DataFrame:
    """Shape and error of each file's histogram for each k and stabiliser."""
    grid = qu.skewness(_hist(s, d), "mean_abs").select("syn_id", "med", "spread", F.explode(F.array(F.lit(0.5), F.lit(1.0), F.lit(2.0))).alias("k"))
    grid = grid.withColumn("eps", F.explode(F.array(F.lit(1e-2), F.lit(1e-4), F.lit(1e-6)))).withColumn("dk", F.col("spread") / (F.col("med") + F.col("eps")))
    grid = grid.withColumn("shape", F.col("k") / (F.col("dk") + F.col("eps")) + 1.0).withColumn("r", qu.error_ratio(F.lit(1 / 3), "shape"))
    return grid.select("syn_id", "k", "eps", F.round("dk", 4).alias("dk"), F.round("shape", 3).alias("shape"), F.round("r", 4).alias("r"))


def _worked(s: Spark, hist: DataFrame) -> DataFrame:
    """Answers and errors of three queries over buckets of 15, at given shapes."""
    q = s.createDataFrame([(1, 0.0, 5.0), (2, 0.0, 15.0), (3, 5.0, 20.0)], "q_id long, q_lo double, q_hi double")
    met = rj.interval_join(hist, q, 15.0, ("lo", "hi"), ("q_lo", "q_hi"))
    over = F.least("hi", "q_hi") - F.greatest("lo", "q_lo")
    met = met.withColumn("shape", F.explode(F.array(F.lit(6.51), F.lit(52.23))))
    per = met.select("q_id", "shape", over.alias("o"), (F.col("v") * over / 15.0).alias("part"), qu.error_ratio(over / 15.0, "shape").alias("r"))
    return rounded(per.groupBy("q_id", "shape").agg(F.sum("part").alias("ans"), (F.sum(F.col("o") * F.col("r")) / F.sum("o")).alias("err")))


def worked_example(s: Spark, d: str) -> DataFrame:
    """The published example's buckets and queries over the events with values below 45."""
    low = wl.pts_events(s, d).filter("y >= 0 AND y < 45").withColumn("file_id", F.lit("low"))
    return _worked(s, hi.hist1d(low, "y", 3, (0.0, 45.0)).select("lo", "hi", "v"))


def range_answer_1d(s: Spark, d: str) -> DataFrame:
    return rounded(es.range_est(_merged(s, d), _qy(s)).select("q_id", "est"))


def range_quality_1d(s: Spark, d: str) -> DataFrame:
    return rounded(es.range_est(_merged(s, d), _qy(s), k=1.0, eps=1e-2))


def range_answer_2d(s: Spark, d: str) -> DataFrame:
    h = hi.hist2d(wl.pts_events(s, d, 8), (16, 16))
    xl, yl = (al.align(hi.marginal(h, c), 12, "uniform") for c in "xy")
    return rounded(es.range_est2d(re_.merge2d(h, xl, yl), xl, yl, wl.q_uniform(s, 100)).select("q_id", "est"), 3)


def range_answer_sat(s: Spark, d: str) -> DataFrame:
    """As range_answer_2d, from a summed-area table."""
    h = hi.hist2d(wl.pts_events(s, d, 8), (16, 16))
    xl, yl = (al.align(hi.marginal(h, c), 12, "uniform") for c in "xy")
    return rounded(es.range_est_sat(re_.merge2d(h, xl, yl), xl, yl, wl.q_uniform(s, 100)), 3)


def range_quality_2d(s: Spark, d: str) -> DataFrame:
    h = hi.hist2d(wl.pts_events(s, d, 8), (16, 16))
    xl, yl = (al.align(hi.marginal(h, c), 12, "data_driven") for c in "xy")
    return rounded(es.range_est2d(re_.merge2d(h, xl, yl), xl, yl, wl.q_uniform(s, 100), 1.0, 1e-2))


def range_exact_1d(s: Spark, d: str) -> DataFrame:
    return es.range_exact(wl.pts_events(s, d), _qy(s), ("y",))


def range_exact_2d(s: Spark, d: str) -> DataFrame:
    return es.range_exact(wl.pts_events(s, d), wl.q_uniform(s, 200))


# --- combination -----------------------------------------------------------------------------------------------


def cells_1d(s: Spark, d: str) -> DataFrame:
    return rounded(al.cells(_hist(s, d)))


def cells_slabs(s: Spark, d: str) -> DataFrame:
    """The same cells from ranks dealt into slabs."""
    return rounded(al.cells(_hist(s, d), slabs=5))


def cells_2d_axes(s: Spark, d: str) -> DataFrame:
    h = hi.hist2d(wl.pts_events(s, d, 8), (8, 8))
    bounds = re_.axis_bounds(h, "x").withColumn("dim", F.lit("x")).unionByName(re_.axis_bounds(h, "y").withColumn("dim", F.lit("y")))
    return rounded(al.cells(bounds, ("dim",)))


def cell_values(s: Spark, d: str) -> DataFrame:
    return rounded(al.cell_values(_hist(s, d)))


def cell_values_slabs(s: Spark, d: str) -> DataFrame:
    """The same sweep dealt into slabs with a carry-in each."""
    return rounded(al.cell_values(_hist(s, d), slabs=6))


def reshape_count_1d(s: Spark, d: str) -> DataFrame:
    h = _hist(s, d)
    return rounded(re_.reshape_counts(h, al.align(h, 20, "uniform")))


def reshape_count_2d(s: Spark, d: str) -> DataFrame:
    h = hi.hist2d(wl.pts_events(s, d, 8), (8, 8))
    xl, yl = (al.align(hi.marginal(h, c), 10, "uniform") for c in "xy")
    return rounded(re_.merge2d(h, xl, yl))


def reshape_ratio(s: Spark, d: str) -> DataFrame:
    h = _hist(s, d)
    return rounded(re_.reshape_ratio(h, al.align(h, 20, "uniform")))


def merge_uniform_1d(s: Spark, d: str) -> DataFrame:
    return rounded(_merged(s, d), 8)


def merge_uniform_2d(s: Spark, d: str) -> DataFrame:
    h = hi.hist2d(wl.pts_events(s, d, 20), (16, 16))
    xl, yl = (al.align(hi.marginal(h, c), 16, "uniform") for c in "xy")
    return rounded(re_.with_cell_bounds(re_.merge2d(h, xl, yl), xl, yl), 8)


def merge_random_1d(s: Spark, d: str) -> DataFrame:
    h = _hist(s, d)
    lay = al.align(h, 12, "random", seed=3)
    return rounded(re_.merge(re_.reshape_counts(h, lay), lay))


def _combined(strategy: str, **more):
    def run(s: Spark, d: str) -> DataFrame:
        h = _hist(s, d)
        lay = al.align(h, 24, strategy, **{k: v(s) if callable(v) else v for k, v in more.items()})
        return rounded(re_.merge(re_.reshape_counts(h, lay), lay))

    return run


def combine_grid(s: Spark, d: str) -> DataFrame:
    """Data-driven layout of each axis on its own; the grid is their product."""
    h = hi.hist2d(wl.pts_events(s, d, 8), (16, 16))
    xl, yl = (al.align(hi.marginal(h, c), 12, "data_driven") for c in "xy")
    return rounded(re_.with_cell_bounds(re_.merge2d(h, xl, yl), xl, yl))


def combine_incremental(s: Spark, d: str) -> DataFrame:
    """A merged histogram is a source itself: half the files, then the result with the rest."""
    from geosyn.plans.combine import combine_tree

    return rounded(combine_tree(_hist(s, d), 24, "uniform", fan_in=4).hist, 8)


def objective_parts(s: Spark, d: str) -> DataFrame:
    h = _hist(s, d)
    return rounded(al.objective_parts(al.align(h, 24, "uniform"), h, k=1.0, eps=1e-2), 3)


def merging_rate_cells(s: Spark, d: str) -> DataFrame:
    """Buckets left at each of the twelve merging rates."""
    n = al.cells(_hist(s, d)).agg(F.count(F.lit(1)).alias("cells"))
    pct = F.explode(F.array(*[F.lit(p) for p in RATES]))
    return n.withColumn("pct", pct).select("pct", "cells", F.greatest(F.lit(1), F.ceil(F.col("cells") * F.col("pct") / 100.0)).cast("long").alias("m"))


RATES = (1, 2, 5, 10, 15, 20, 30, 40, 50, 60, 80, 100)

# --- boxes -----------------------------------------------------------------------------------------------------


def geom_hist(s: Spark, d: str) -> DataFrame:
    return rounded(ge.geom_hist(wl.rect_dwell(s, d, "click"), BOX, (8, 8)))


def geom_regrid(s: Spark, d: str) -> DataFrame:
    m = ge.merge_geom(ge.geom_hist(wl.rect_dwell(s, d, "click"), BOX, (8, 8)))
    return rounded(ge.regrid_geom(m, (*BOX, 8, 8), (0.0, 740.0, 0.0, 540.0, 5, 6)))


def _regions(s: Spark, d: str, kind: str, res: int, regions: int = 5) -> DataFrame:
    boxes = wl.rect_dwell(s, d, kind)
    return ge.combine_geom(ge.geom_hist(boxes, BOX, (res, res)), ge.covered_ranges(boxes), BOX, res, regions)


def geom_combine(s: Spark, d: str) -> DataFrame:
    """Five merged geometric histograms of one side, columns in proportion to the boxes that a region covers."""
    return rounded(_regions(s, d, "click", 8))


def join_est_geom_regions(s: Spark, d: str) -> DataFrame:
    """Join size for every pair of five combined histograms a side."""
    return rounded(ge.join_est_regions(_regions(s, d, "click", 16), _regions(s, d, "view", 16)), 2)


def join_est_geom(s: Spark, d: str) -> DataFrame:
    a, b = (ge.merge_geom(ge.geom_hist(wl.rect_dwell(s, d, t), BOX, (16, 16))) for t in ("click", "view"))
    return rounded(ge.join_est_geom(a, b), 2)


def join_exact_boxes(s: Spark, d: str) -> DataFrame:
    return ge.join_exact(wl.rect_dwell(s, d, "click"), wl.rect_dwell(s, d, "view"), (8.0, 30.0))


def sketch_counters(s: Spark, d: str) -> DataFrame:
    return sk.sketch(wl.rect_dwell(s, d, "click"), BOX, 8, 8)


def sketch_merge(s: Spark, d: str) -> DataFrame:
    return sk.combine_sketches(sk.sketch(wl.rect_dwell(s, d, "click", 8), BOX, 8, 8))


def join_est_sketch(s: Spark, d: str) -> DataFrame:
    a, b = (sk.combine_sketches(sk.sketch(wl.rect_dwell(s, d, t), BOX, 8, 32, half=t == "view")) for t in ("click", "view"))
    return rounded(sk.join_est_sketch(a, b), 2)


# --- samples ---------------------------------------------------------------------------------------------------


def sample_uniform(s: Spark, d: str) -> DataFrame:
    return rounded(sa.uniform_sample(wl.pts_events(s, d, 8), 50).select("file_id", "id", "y", "prio", "n", "big_n", "w"))


def sample_bernoulli(s: Spark, d: str) -> DataFrame:
    return rounded(sa.bernoulli(wl.pts_events(s, d, 8), 0.05).select("file_id", "id", "y", "prio", "w"))


def _lines(s: Spark, d: str) -> DataFrame:
    t = wl.read_table(s, d, "lineitem")
    return t.select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("id"), F.pmod("l_orderkey", F.lit(8)).cast("string").alias("file_id"), "l_returnflag", "l_orderkey", F.col("l_extendedprice").alias("y"))


def sample_stratified(s: Spark, d: str) -> DataFrame:
    return rounded(sa.stratified_sample(_lines(s, d), "l_returnflag", 40, ties=("y",)).select("file_id", "l_returnflag", "id", "y", "n", "big_n", "w"))


def sample_merge(s: Spark, d: str) -> DataFrame:
    return rounded(sa.combine_samples(sa.uniform_sample(wl.pts_events(s, d, 8), 100), 200).select("file_id", "id", "y", "prio", "w"))


def range_est_sample(s: Spark, d: str) -> DataFrame:
    return rounded(es.range_est_sample(sa.uniform_sample(wl.pts_events(s, d, 8), 100).select("stratum", "n", "big_n", "y"), _qy(s)))


def groupby_est(s: Spark, d: str) -> DataFrame:
    return rounded(es.groupby_est(sa.stratified_sample(_lines(s, d), "l_returnflag", 40, ties=("y",)), ["l_returnflag"], "y"), 2)


def equijoin_est(s: Spark, d: str) -> DataFrame:
    """lineitem and orders, both sampled by a hash of the order key at one rate."""
    o = wl.read_table(s, d, "orders").select(F.col("o_orderkey").alias("id"))
    li = wl.read_table(s, d, "lineitem").select(F.col("l_orderkey").alias("id"))
    return rounded(es.equijoin_est(sa.bernoulli(li, 0.1), sa.bernoulli(o, 0.1), "id"), 2)


def equijoin_exact(s: Spark, d: str) -> DataFrame:
    o, li = wl.read_table(s, d, "orders"), wl.read_table(s, d, "lineitem")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).agg(F.count(F.lit(1)).alias("exact"))


def join_est_sample(s: Spark, d: str) -> DataFrame:
    """Spatial join size from Bernoulli samples of both sides: pairs of sampled boxes over both rates."""
    a, b = (sa.bernoulli(wl.rect_dwell(s, d, t), 0.5) for t in ("click", "view"))
    return ge.join_exact(a, b, (8.0, 30.0)).select((F.col("exact") * 4.0).alias("est"))


# --- wavelets, clusters, function sketches ------------------------------------------------------------------------


def wavelet_haar_level(s: Spark, d: str) -> DataFrame:
    return rounded(wv.haar_level(_hist(s, d)))


def wavelet_build(s: Spark, d: str) -> DataFrame:
    return rounded(wv.build_wavelet(hi.hist2d(wl.pts_events(s, d, 4), (16, 16)), (16, 16), 32))


def wavelet_merge(s: Spark, d: str) -> DataFrame:
    h = hi.hist1d(wl.pts_events(s, d, 4), "y", 16, (0.0, 500.0))
    return rounded(wv.merge_wavelets(wv.build_wavelet(h, (16, 1), 16), 12))


def _cells_as_points(s: Spark, d: str) -> DataFrame:
    h = hi.hist2d(wl.pts_events(s, d, 4), (12, 12))
    return h.select(((F.col("xlo") + F.col("xhi")) / 2).alias("x"), ((F.col("ylo") + F.col("yhi")) / 2).alias("y"), F.col("v").alias("w"))


CENTRES = [(100.0, 20.0), (300.0, 60.0), (500.0, 120.0), (650.0, 30.0)]


def cluster_lloyd_step(s: Spark, d: str) -> DataFrame:
    return rounded(es.lloyd_step(_cells_as_points(s, d), CENTRES), 3)


def cluster_lloyd(s: Spark, d: str) -> DataFrame:
    return rounded(es.cluster_est(_cells_as_points(s, d), 4), 3)


def cluster_kmeans(s: Spark, d: str) -> DataFrame:
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    data = VectorAssembler(inputCols=["x", "y"], outputCol="features").transform(_cells_as_points(s, d))
    model = KMeans(k=4, seed=1, weightCol="w", maxIter=10).fit(data)
    return s.createDataFrame([(i, float(c[0]), float(c[1])) for i, c in enumerate(model.clusterCenters())], "c int, x double, y double")


def function_sketches(s: Spark, d: str) -> DataFrame:
    """Fully mergeable sketches per file, then merged: distinct users (HLL) and the median value (KLL)."""
    e = wl.read_table(s, d, "events").groupBy(F.pmod("event_id", F.lit(8)).alias("f")).agg(F.hll_sketch_agg("user_id", F.lit(12)).alias("h"), F.expr("kll_sketch_agg_double(value)").alias("q"))
    return e.agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("users"), F.expr("kll_sketch_get_quantile_double(kll_merge_agg_double(q), 0.5)").alias("median"))


# --- lifecycle, baselines and measures ------------------------------------------------------------------------------


def index_candidates(s: Spark, d: str) -> DataFrame:
    index = hi.file_extents(wl.pts_events(s, d, "day")).select("file_id", F.col("xlo").alias("f_lo"), F.col("xhi").alias("f_hi"))
    return es.candidates(index, wl.axis(wl.q_uniform(s, 100), "x")).select("file_id", "q_id")


def unmerged_search(s: Spark, d: str) -> DataFrame:
    return rounded(es.unmerged_search(_hist(s, d), _qy(s)))


def _answers(s: Spark, d: str, strategies, rates, queries=None, training=None) -> DataFrame:
    from geosyn.plans.experiments import accuracy_by_rate

    return accuracy_by_rate(_hist(s, d), wl.pts_events(s, d).select("y"), queries if queries is not None else _qy(s), strategies, rates, training)


def are_by_rate(s: Spark, d: str) -> DataFrame:
    return rounded(_answers(s, d, ["uniform"], [0.05, 0.1, 0.25, 0.5]).select("pct", "are", "n_zero"), 3)


def abs_by_rate(s: Spark, d: str) -> DataFrame:
    return rounded(_answers(s, d, ["uniform"], [0.05, 0.1, 0.25, 0.5]).select("pct", "abs"), 2)


def accuracy_by_strategy(s: Spark, d: str) -> DataFrame:
    """Data-driven layouts against the three baselines and the unmerged search."""
    return rounded(_answers(s, d, ["data_driven", "align_only", "uniform", "random", "voptimal", "unmerged"], [0.05, 0.1, 0.25, 0.5]))


def accuracy_hot_region(s: Spark, d: str) -> DataFrame:
    """Query-driven layout, trained on a few hot queries, against the baselines."""
    q = wl.axis(wl.q_hot(s, 430), "y")
    return rounded(_answers(s, d, ["query_driven", "uniform", "random", "voptimal", "unmerged"], [0.1, 0.25], q, wl.q_train(q)))


def accuracy_ablation(s: Spark, d: str) -> DataFrame:
    q = _qy(s)
    return rounded(_answers(s, d, ["align_only", "density_only", "combine25", "combine50", "combine75", "query_driven", "uniform", "unmerged"], [0.25], q, wl.q_train(q)))


def _grid_accuracy(s: Spark, d: str, queries: DataFrame, strategies: list[str], rates, **more) -> DataFrame:
    from geosyn.plans.grids import accuracy

    p = wl.pts_events(s, d, 8)
    return rounded(accuracy(hi.hist2d(p, (12, 12)), p, queries, strategies, [r / 100 for r in rates], **more), 3)


def accuracy_grid(s: Spark, d: str) -> DataFrame:
    """2D range counts at twelve merging rates: each axis aligned on its own, data-driven against the three baselines and the unmerged search."""
    return _grid_accuracy(s, d, wl.q_uniform(s, 200), ["data_driven", "align_only", "voptimal", "uniform", "random", "unmerged"], RATES)


def accuracy_grid_baselines(s: Spark, d: str) -> DataFrame:
    """The rows of accuracy_grid that need no merging loop: uniform, the mean of ten random runs, unmerged."""
    return _grid_accuracy(s, d, wl.q_uniform(s, 200), ["uniform", "random", "unmerged"], RATES)


def accuracy_grid_hot(s: Spark, d: str) -> DataFrame:
    """A hot region: the query-driven layout learns each axis from the training queries' ends on it."""
    q = wl.q_hot(s, 430)
    return _grid_accuracy(s, d, q, ["query_driven", "data_driven", "voptimal", "uniform", "random", "unmerged"], RATES, training=wl.q_train(q))


def accuracy_grid_ablation(s: Spark, d: str) -> DataFrame:
    """All objectives at two rates, with the error of the merged histogram itself beside that of its answers."""
    q = wl.q_uniform(s, 200)
    names = ["align_only", "density_only", "combine25", "combine50", "combine75", "source_overlap", "scaled_density", "query_driven", "uniform"]
    return _grid_accuracy(s, d, q, [*names, "unmerged"], (10, 25), training=wl.q_train(q), panel=True)


def accuracy_grid_uniform_panel(s: Spark, d: str) -> DataFrame:
    """The uniform rows of the ablation, at all rates."""
    return _grid_accuracy(s, d, wl.q_uniform(s, 200), ["uniform"], RATES, panel=True)


def merge_error_hist(s: Spark, d: str) -> DataFrame:
    """Mean absolute error of the merged buckets against a recount."""
    m = _merged(s, d)
    lo, hi_ = _ext(s, d)
    pts = wl.pts_events(s, d)
    ix = hi.bucket_of(F.col("y"), F.lit(lo), F.lit(hi_), 24)
    return rounded(me.hist_abs(m, pts.groupBy(ix.alias("b_ix")).agg(F.count(F.lit(1)).alias("v"))))


def calibration_deciles(s: Spark, d: str) -> DataFrame:
    q = _qy(s)
    a = es.range_est(_merged(s, d), q, 1.0, 1e-2).join(es.range_exact(wl.pts_events(s, d), q, ("y",)), "q_id")
    return rounded(me.calibration(a.withColumn("err", F.round("err", 6))), 3)


def overlap_skew_grid(s: Spark, d: str) -> DataFrame:
    """Error of a bucket's answer by overlap share, for a skewed and a nearly even column."""
    even = wl.read_table(s, d, "orders").select(F.pmod("o_orderkey", F.lit(8)).cast("string").alias("file_id"), F.col("o_totalprice").alias("y"))
    out = None
    for name, pts in (("skewed", wl.pts_events(s, d).select("file_id", "y")), ("even", even)):
        ext = pts.groupBy("file_id").agg(F.min("y").alias("lo"), F.max("y").alias("hi"), F.count(F.lit(1)).alias("v"))
        q = ext.withColumn("share", F.explode(F.array(*[F.lit(k / 10) for k in range(1, 11)])))
        q = q.withColumn("to", F.when(F.col("share") == 1.0, F.col("hi")).otherwise(F.col("lo") + (F.col("hi") - F.col("lo")) * F.col("share")))
        hit = pts.join(q, "file_id").groupBy("file_id", "share").agg(F.sum(F.when(F.col("y") <= F.col("to"), 1).otherwise(0)).alias("exact"), F.first("v").alias("v"))
        part = hit.groupBy("share").agg(F.avg(F.abs(F.col("v") * F.col("share") - F.col("exact")) / F.greatest("exact", F.lit(1))).alias("are")).select(F.lit(name).alias("data"), "share", "are")
        out = part if out is None else out.unionByName(part)
    return rounded(out)


def space_by_type(s: Spark, d: str) -> DataFrame:
    """Bytes of each kind of summary at 8 bytes a number."""
    p, b = wl.pts_events(s, d, 8), wl.rect_dwell(s, d, "click")
    kinds = [("count_2d", hi.hist2d(p, (16, 16)), 1), ("count_1d", _hist(s, d), 1), ("geometric", ge.geom_hist(b, BOX, (8, 8)), 4), ("sketch", sk.sketch(b, BOX, 8, 8), 1), ("sample", sa.uniform_sample(p, 50), 2)]
    out = None
    for name, df, per in kinds:
        part = df.agg(F.count(F.lit(1)).alias("rows")).select(F.lit(name).alias("kind"), "rows", (F.col("rows") * 8 * per).alias("bytes"))
        out = part if out is None else out.unionByName(part)
    return out


def mixed_workload(s: Spark, d: str) -> DataFrame:
    """Lazy, eager and partial engines over rounds of inserts and queries, all day files: answers of each round."""
    from geosyn.plans.engine import run_mixed

    return run_mixed(s, d, queries=200).drop("insert_s", "query_s")


def mixed_rebuilt(s: Spark, d: str) -> DataFrame:
    """The systems that rebuild their summary: both must have the answers of one grid over all files so far."""
    from geosyn.plans.engine import run_mixed

    return run_mixed(s, d, queries=200, engines=("lazy", "eager")).drop("insert_s", "query_s")


def loading_cells(s: Spark, d: str) -> DataFrame:
    """Cells of the 2D summaries when the same points lie in more and more files."""
    from geosyn.plans.experiments import loading_by_files

    return loading_by_files(s, lambda n: wl.pts_lineitem(s, d, n), (20, 50, 100), 16).select("files", "cells")


def join_sizes_packed(s: Spark, d: str) -> DataFrame:
    """The same join sizes from packed summaries, at two resolutions."""
    from geosyn.plans.experiments import spatial_join_latency

    return spatial_join_latency(s, d, (8, 16)).select("res", "pairs", F.round("est", 2).alias("est"), "exact")


def ingest_overhead(s: Spark, d: str) -> DataFrame:
    from geosyn.plans.experiments import ingest_overhead

    return ingest_overhead(s, wl.pts_events(s, d, 20), wl.rect_dwell(s, d, "click", 20), res=16)


def spatial_join_latency(s: Spark, d: str) -> DataFrame:
    from geosyn.plans.experiments import spatial_join_latency

    return spatial_join_latency(s, d, (8, 16))


def combine_by_parts(s: Spark, d: str) -> DataFrame:
    """Cells and buckets when a lake has 20, 50 or 100 parts."""
    out = None
    for n in (20, 50, 100):
        part = al.cells(_hist(s, d, n)).agg(F.count(F.lit(1)).alias("cells")).select(F.lit(n).alias("parts"), "cells", F.ceil(F.col("cells") * 0.1).cast("long").alias("m"))
        out = part if out is None else out.unionByName(part)
    return out


def density_led_layout(s: Spark, d: str) -> DataFrame:
    """Squared error of cell densities inside merged buckets: data-driven against uniform over files of one type each."""
    h = _hist(s, d, "type", 12)
    cv = al.cell_values(h)
    out = None
    for name in ("density_only", "uniform"):
        lay = al.align(h, 4, name).select("b_ix", F.col("lo").alias("b_lo"), F.col("hi").alias("b_hi"))
        met = rj.interval_join(cv, lay, 20.0, ("lo", "hi"), ("b_lo", "b_hi"))
        w = F.least("hi", "b_hi") - F.greatest("lo", "b_lo")
        per = met.select("b_ix", w.alias("w"), "d").groupBy("b_ix").agg((F.sum(F.col("w") * F.col("d") * F.col("d")) - F.pow(F.sum(F.col("w") * F.col("d")), 2) / F.sum("w")).alias("sse"))
        part = per.agg(F.sum("sse").alias("sse")).select(F.lit(name).alias("layout"), "sse")
        out = part if out is None else out.unionByName(part)
    return rounded(out, 2)


# --- surround ------------------------------------------------------------------------------------------------------


def scan_filter_project(s: Spark, d: str) -> DataFrame:
    t = wl.read_table(s, d, "lineitem")
    return t.filter((F.col("l_shipdate") >= F.lit("1997-01-01").cast("timestamp_ntz")) & F.col("l_quantity").between(10, 20)).select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("revenue"))


def _co(s: Spark, d: str):
    return wl.read_table(s, d, "customer"), wl.read_table(s, d, "orders")


def join_inner(s: Spark, d: str) -> DataFrame:
    c, o = _co(s, d)
    return c.join(o, c["c_custkey"] == o["o_custkey"]).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


def join_left(s: Spark, d: str) -> DataFrame:
    c, o = _co(s, d)
    return c.join(o, c["c_custkey"] == o["o_custkey"], "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


def join_full(s: Spark, d: str) -> DataFrame:
    a = wl.read_table(s, d, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("customers"))
    b = wl.read_table(s, d, "supplier").groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("suppliers"))
    return a.join(b, a["c_nationkey"] == b["s_nationkey"], "full").select(F.coalesce("c_nationkey", "s_nationkey").alias("nationkey"), "customers", "suppliers")


def join_semi(s: Spark, d: str) -> DataFrame:
    c, o = _co(s, d)
    return c.join(o.filter("o_totalprice > 400000"), c["c_custkey"] == o["o_custkey"], "left_semi").select("c_custkey")


def join_anti(s: Spark, d: str) -> DataFrame:
    c, o = _co(s, d)
    return c.join(o, c["c_custkey"] == o["o_custkey"], "left_anti").select("c_custkey")


def join_theta(s: Spark, d: str) -> DataFrame:
    """Suppliers by balance class: a range condition as a binned equi-join."""
    classes = s.createDataFrame([(k, k * 1000.0 - 1000.0, k * 1000.0) for k in range(12)], "class int, lo double, hi double")
    pts = wl.read_table(s, d, "supplier").select("s_suppkey", F.col("s_acctbal").alias("p0"), (F.col("s_acctbal") + 1e-9).alias("p1"))
    return rj.interval_join(pts, classes, 1000.0, ("p0", "p1"), ("lo", "hi")).filter((F.col("p0") >= F.col("lo")) & (F.col("p0") < F.col("hi"))).groupBy("class").agg(F.count(F.lit(1)).alias("n"))


def join_interval_binned(s: Spark, d: str) -> DataFrame:
    a = wl.rect_dwell(s, d, "click").select(F.col("id").alias("a_id"), F.col("xlo").alias("a_lo"), F.col("xhi").alias("a_hi"))
    b = wl.rect_dwell(s, d, "purchase").select(F.col("id").alias("b_id"), F.col("xlo").alias("b_lo"), F.col("xhi").alias("b_hi"))
    return rj.interval_join(a, b, 4.0, ("a_lo", "a_hi"), ("b_lo", "b_hi")).groupBy("a_id").agg(F.count(F.lit(1)).alias("n"))


def join_asof(s: Spark, d: str) -> DataFrame:
    e = wl.read_table(s, d, "events")
    left = e.filter("event_type = 'purchase'").select("user_id", "ts", "event_id")
    right = e.filter("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return rounded(rj.asof_join(left, right, "user_id", "ts", "value").select("event_id", F.col("value").alias("last_click")))


def lateral_top(s: Spark, d: str) -> DataFrame:
    """Two largest orders of each customer."""
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return wl.read_table(s, d, "orders").withColumn("rn", F.row_number().over(w)).filter("rn <= 2").select("o_custkey", "o_orderkey", F.col("rn").cast("long").alias("rn"))


def _flags(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "lineitem")


def agg_rollup(s: Spark, d: str) -> DataFrame:
    return _flags(s, d).rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"))


def agg_cube(s: Spark, d: str) -> DataFrame:
    return _flags(s, d).cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("gid"))


def agg_gsets(s: Spark, d: str) -> DataFrame:
    return _flags(s, d).groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")).select("l_returnflag", "l_linestatus", "n")


def agg_distinct(s: Spark, d: str) -> DataFrame:
    return _flags(s, d).groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


def agg_percentile(s: Spark, d: str) -> DataFrame:
    return rounded(_flags(s, d).groupBy("l_returnflag").agg(F.median("l_extendedprice").alias("med"), F.percentile("l_extendedprice", 0.9).alias("p90"), F.stddev("l_quantity").alias("sd")))


def agg_filtered(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "events").groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.round(F.sum(F.when(F.col("event_type") == "purchase", F.col("value"))), 4).alias("bought"))


def agg_pivot(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "events").groupBy(F.pmod("user_id", F.lit(10)).alias("u")).pivot("event_type", ["click", "view", "purchase"]).agg(F.count(F.lit(1)))


def win_rank(s: Spark, d: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return wl.read_table(s, d, "customer").select("c_custkey", F.rank().over(w).cast("long").alias("rk"), F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"))


def win_lag(s: Spark, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return rounded(wl.read_table(s, d, "events").select("event_id", F.lag("value").over(w).alias("prev"), F.lead("value").over(w).alias("next")))


def win_running(s: Spark, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return wl.read_table(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w.rowsBetween(-2, 0)), 2).alias("last3"), F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("nth"))


def topk_global(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(50).select("o_orderkey", "o_totalprice")


def topk_group(s: Spark, d: str) -> DataFrame:
    w = Window.partitionBy("l_returnflag").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber")
    return _flags(s, d).withColumn("rn", F.row_number().over(w)).filter("rn <= 10").select("l_returnflag", "l_orderkey", "l_linenumber", F.col("rn").cast("long").alias("rn"))


def set_union(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "customer").select(F.col("c_nationkey").alias("k")).unionByName(wl.read_table(s, d, "supplier").select(F.col("s_nationkey").alias("k"))).distinct()


def set_intersect(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(wl.read_table(s, d, "supplier").select(F.col("s_nationkey").alias("k")))


def set_except(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "nation").select(F.col("n_nationkey").alias("k")).exceptAll(wl.read_table(s, d, "supplier").select(F.col("s_nationkey").alias("k")).distinct())


def json_props(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))


def string_fns(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.length("html").cast("long").alias("n"), F.upper(F.substring("url", 1, 5)).alias("scheme"))


def date_fns(s: Spark, d: str) -> DataFrame:
    return wl.read_table(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.quarter("o_orderdate").cast("long").alias("q")).agg(F.count(F.lit(1)).alias("n"))


def array_fns(s: Spark, d: str) -> DataFrame:
    e = F.transform("embedding", lambda x: x.cast("double"))
    return rounded(wl.read_table(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x).alias("sq"), F.array_max(e).alias("top")), 3)


def stream_tumbling(s: Spark, d: str) -> DataFrame:
    from geosyn.streaming.ingest import run_windows

    return run_windows(s, d, "1 day")


def stream_sliding(s: Spark, d: str) -> DataFrame:
    from geosyn.streaming.ingest import run_windows

    return run_windows(s, d, "1 day", "6 hours")


def stream_session(s: Spark, d: str) -> DataFrame:
    from geosyn.streaming.ingest import run_sessions

    return run_sessions(s, d, "30 minutes")


def stream_synopses(s: Spark, d: str) -> DataFrame:
    """One partial histogram a micro-batch, then combined: equals the batch histogram on the same fixed buckets."""
    from geosyn.streaming.ingest import run_synopses

    return run_synopses(s, d)


def stream_distinct(s: Spark, d: str) -> DataFrame:
    """Duplicate events within the watermark are dropped; the file has none, so all stay."""
    from geosyn.streaming.ingest import run_distinct

    return run_distinct(s, d)


def stream_static_join(s: Spark, d: str) -> DataFrame:
    """Streamed rows counted in the buckets of a merged layout that stands still."""
    from geosyn.streaming.ingest import run_layout_counts

    lay = al.align(_hist(s, d), 24, "uniform")
    return run_layout_counts(s, d, lay)


def source_formats(s: Spark, d: str) -> DataFrame:
    """The same histogram through Parquet, ORC, CSV and JSON and back."""
    from geosyn.storage import fresh_path

    h, out = _hist(s, d), None
    for kind in ("parquet", "orc", "csv", "json"):
        path = fresh_path(s, "format-" + kind)
        h.write.format(kind).option("header", "true").save(path)
        part = s.read.format(kind).schema(h.schema).option("header", "true").load(path).agg(F.count(F.lit(1)).alias("rows"), F.sum("v").alias("total")).select(F.lit(kind).alias("kind"), "rows", "total")
        out = part if out is None else out.unionByName(part)
    return out


def file_paths(s: Spark, d: str) -> DataFrame:
    """Rows by physical file, from the scan's metadata column."""
    return wl.read_table(s, d, "orders").groupBy(F.element_at(F.split(F.col("_metadata.file_path"), "/"), -1).alias("file")).agg(F.count(F.lit(1)).alias("n"))


def sql_surface(s: Spark, d: str) -> DataFrame:
    from geosyn.sqlapi import register

    register(s)
    _merged(s, d).createOrReplaceTempView("geosyn_merged")
    return s.sql("SELECT * FROM approx_range(TABLE(SELECT lo, hi, v FROM geosyn_merged) WITH SINGLE PARTITION, 20.0D, 80.0D)")


def sql_join(s: Spark, d: str) -> DataFrame:
    from geosyn.sqlapi import register

    register(s)
    a, b = (ge.merge_geom(ge.geom_hist(wl.rect_dwell(s, d, t), BOX, (16, 16))).withColumn("side", F.lit(k)) for k, t in enumerate(("click", "view")))
    a.unionByName(b).createOrReplaceTempView("geosyn_sides")
    return s.sql("SELECT round(est, 2) AS est FROM approx_join(TABLE(SELECT side, ix, iy, c, o, h, v FROM geosyn_sides) WITH SINGLE PARTITION)")


def sql_groupby(s: Spark, d: str) -> DataFrame:
    from geosyn.sqlapi import register

    register(s)
    sa.stratified_sample(_lines(s, d), "l_returnflag", 40, ties=("y",)).select(F.col("l_returnflag").alias("key"), "y", "w").createOrReplaceTempView("geosyn_sample")
    return s.sql("SELECT key AS l_returnflag, round(est_count, 2) AS est_count, round(est_sum, 2) AS est_sum, round(est_avg, 2) AS est_avg, round(ci_sum, 2) AS ci_sum FROM approx_groupby(TABLE(SELECT key, y, w FROM geosyn_sample) PARTITION BY key)")


def sql_cluster(s: Spark, d: str) -> DataFrame:
    from geosyn.sqlapi import register

    register(s)
    _cells_as_points(s, d).createOrReplaceTempView("geosyn_cells")
    return s.sql("SELECT c, round(x, 3) AS x, round(y, 3) AS y, CAST(w AS BIGINT) AS w FROM approx_cluster(TABLE(SELECT x, y, CAST(w AS DOUBLE) AS w FROM geosyn_cells) WITH SINGLE PARTITION, 4)")


def ingest_one_pass(s: Spark, d: str) -> DataFrame:
    """Counts on both axes, a grid and a sample of every file from one pass over the rows: rows and totals of each kind."""
    from geosyn.plans.ingest import ingest

    out = None
    for kind, df in ingest(wl.pts_events(s, d, 8)).items():
        total = F.sum("v") if "v" in df.columns else F.round(F.sum("w")).cast("long")
        part = df.agg(F.count(F.lit(1)).alias("rows"), total.alias("total")).select(F.lit(kind).alias("kind"), "rows", "total")
        out = part if out is None else out.unionByName(part)
    return out


def motivation_layouts(s: Spark, d: str) -> DataFrame:
    """Four buckets from six overlapping sources of three buckets, led by densities, by errors, by both, and by equal width; summed values in each."""
    h, out = _hist(s, d, 6, 3), None
    for name in ("density_only", "align_only", "data_driven", "uniform"):
        lay = al.align(h, 4, name)
        part = re_.merge(re_.reshape_counts(h, lay), lay).withColumn("layout", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return rounded(out)


def planner_choice(s: Spark, d: str) -> DataFrame:
    from geosyn.plans.planner import demo

    return demo(s, d)


COMBINED = {
    "combine_data_driven": _combined("data_driven"),
    "combine_align_only": _combined("align_only"),
    "combine_density_only": _combined("density_only"),
    "combine_25": _combined("combine25"),
    "combine_75": _combined("combine75"),
    "combine_source_overlap": _combined("data_driven", overlap_base="source"),
    "combine_scaled_density": _combined("data_driven", density_scale="max"),
    "combine_voptimal": _combined("voptimal"),
    "combine_query_driven": _combined("query_driven", queries=lambda s: wl.axis(wl.q_train(wl.q_uniform(s, 430)), "y")),
    "combine_slabs": _combined("data_driven", slabs=3),
}


def queries() -> dict:
    skip = {"rounded", "queries", "_hist"}
    own = {n: f for n, f in globals().items() if callable(f) and getattr(f, "__module__", "") == __name__ and not n.startswith("_") and n not in skip}
    return own | COMBINED
