"""Accuracy on grids: all layouts of all budgets, and the answers from each, as a few jobs over tables keyed by layout."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from geosyn.functions.quality import EPS, K, shapes
from geosyn.operators import align as al
from geosyn.operators import estimate as es
from geosyn.operators.histogram import marginal
from geosyn.operators.rangejoin import interval_join
from geosyn.plans import measure as me
from geosyn.storage import stored

#: Variants of the data-driven objective beside those of weights.
VARIANTS = {"source_overlap": {"overlap_base": "source"}, "scaled_density": {"density_scale": "max"}}


def margins(hist: DataFrame) -> DataFrame:
    """dim, syn_id, ix, lo, hi, v of both axes of a grid histogram."""
    return marginal(hist, "x").withColumn("dim", F.lit("x")).unionByName(marginal(hist, "y").withColumn("dim", F.lit("y")))


def layouts(margin: DataFrame, strategies: list[str], rates: list[float | int], runs: int = 10, training: DataFrame | None = None, k: float = K, eps: float = EPS) -> DataFrame:
    """lid, strategy, pct, seed, dim, edges: a row an axis and layout. One task for each axis and strategy; one run of the merging loop gives all budgets.

    A rate that is an integer is a number of buckets. training: q_id, xlo, xhi, ylo, yhi, the stated training set; an axis is trained by the queries' ends on it.
    """
    keyed = margin.withColumn("syn_id", F.concat_ws(":", "dim", "syn_id"))
    src = keyed.join(shapes(keyed, k, eps), "syn_id").select("dim", "lo", "hi", (F.col("v") / (F.col("hi") - F.col("lo"))).alias("d"), "shape")
    src = src.withColumn("strategy", F.explode(F.array(*[F.lit(s) for s in strategies])))
    train = training.toPandas() if training is not None else None
    seeds = {s: range(runs) if s == "random" else range(1) for s in strategies}
    first = dict(zip(strategies, np.cumsum([0, *(len(seeds[s]) * len(rates) for s in strategies)]).tolist()))

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        dim, name = frame["dim"].iloc[0], frame["strategy"].iloc[0]
        lo, hi, d, shape = (frame[c].to_numpy(float) for c in ("lo", "hi", "d", "shape"))
        e = np.unique(np.concatenate([lo, hi]))
        budgets = [min(r, len(e) - 1) if isinstance(r, int) else al.merging_budget(len(e) - 1, r) for r in rates]
        out = []
        if name in ("uniform", "random"):
            for seed in seeds[name]:
                for m in budgets:
                    w = (e[-1] - e[0]) / m
                    cuts = [e[0] + j * w for j in range(1, m)] if name == "uniform" else al.random_cuts(e[0], e[-1], m, seed)
                    out.append((seed, np.array([e[0], *cuts, e[-1]])))
        else:
            step = np.zeros(len(e))
            np.add.at(step, np.searchsorted(e, lo), d)
            np.add.at(step, np.searchsorted(e, hi), -d)
            density = np.maximum(np.cumsum(step)[:-1], 0)
            if name == "voptimal":
                goal = al.SquaredError(e, density)
            elif name == "query_driven":
                goal = al.QueryDriven(e, density, train[dim + "lo"].to_numpy(float), train[dim + "hi"].to_numpy(float))
            else:
                goal = al.DataDriven(lo, hi, d, shape, al.STRATEGIES.get(name, 0.5), **VARIANTS.get(name, {}))
            kept = al.greedy_merge(e, budgets, goal)
            out = [(0, e[kept[m]]) for m in budgets]
        pct = [round(100 * m / (len(e) - 1)) if isinstance(r, int) else round(r * 100) for r, m in zip(rates, budgets)]
        rows = [(first[name] + j, name, pct[j % len(rates)], seed, dim, edges.tolist()) for j, (seed, edges) in enumerate(out)]
        return pd.DataFrame(rows, columns=["lid", "strategy", "pct", "seed", "dim", "edges"])

    return src.groupBy("dim", "strategy").applyInPandas(run, "lid int, strategy string, pct int, seed int, dim string, edges array<double>")


def buckets_of(lay: DataFrame) -> DataFrame:
    """lid, dim, b_ix, lo, hi."""
    n = F.size("edges") - 1
    at = lay.select("lid", "dim", "edges", F.explode(F.sequence(F.lit(0), n - 1)).alias("b_ix"))
    return at.select("lid", "dim", "b_ix", F.col("edges")[F.col("b_ix")].alias("lo"), F.col("edges")[F.col("b_ix") + 1].alias("hi"))


def merge_many(hist: DataFrame, margin: DataFrame, lay: DataFrame) -> DataFrame:
    """lid, ix, iy, v: the grid histogram reshaped into every layout and merged there, by two equi-joins on axis maps."""
    src = margin.select("dim", "syn_id", F.col("ix").alias("src_ix"), F.col("lo").alias("s_lo"), F.col("hi").alias("s_hi"))
    tgt = buckets_of(lay)
    part = []
    for dim in "xy":
        one = src.filter(F.col("dim") == dim)
        width = one.agg(F.avg(F.col("s_hi") - F.col("s_lo"))).first()[0] or 1.0
        met = interval_join(one, tgt.filter(F.col("dim") == dim), width, ("s_lo", "s_hi"), ("lo", "hi"), on=("dim",))
        share = (F.least("hi", "s_hi") - F.greatest("lo", "s_lo")) / (F.col("s_hi") - F.col("s_lo"))
        part.append(met.select("lid", "syn_id", F.col("src_ix").alias("i" + dim), F.col("b_ix").alias("t" + dim), share.alias("s" + dim)))
    both = hist.select("syn_id", "ix", "iy", "v").join(part[0], ["syn_id", "ix"]).join(part[1], ["lid", "syn_id", "iy"])
    return both.groupBy("lid", F.col("tx").alias("ix"), F.col("ty").alias("iy")).agg(F.sum(F.col("v") * F.col("sx") * F.col("sy")).alias("v"))


def _by_layout(lay: DataFrame) -> DataFrame:
    """lid, xe, ye: the edges of both axes."""
    edges = lambda dim: lay.filter(F.col("dim") == dim).select("lid", F.col("edges").alias(dim + "e"))
    return edges("x").join(edges("y"), "lid")


def _spot(c: Column, e: Column) -> Column:
    """(index, fraction) of a coordinate among the edges of an axis."""
    at = F.greatest(F.lit(0), F.least(F.size(F.filter(e, lambda b: b <= c)) - 1, F.size(e) - 2))
    frac = (c - e[at]) / (e[at + 1] - e[at])
    return F.struct(at.alias("i"), F.greatest(F.lit(0.0), F.least(F.lit(1.0), frac)).alias("f"))


def answers_many(grids: DataFrame, lay: DataFrame, queries: DataFrame) -> DataFrame:
    """lid, q_id, est: summed-area tables of all layouts, sixteen weighted look-ups a query and layout."""
    edges = stored(_by_layout(lay), "grid-edges")
    full = edges.select("lid", F.explode(F.sequence(F.lit(0), F.size("xe") - 2)).alias("ix"), F.size("ye").alias("ny")).select("lid", "ix", F.explode(F.sequence(F.lit(0), F.col("ny") - 2)).alias("iy"))
    full = full.join(grids, ["lid", "ix", "iy"], "left").na.fill(0.0, ["v"])
    upto = lambda by, o: Window.partitionBy("lid", by).orderBy(o).rowsBetween(Window.unboundedPreceding, 0)
    sat = full.withColumn("row", F.sum("v").over(upto("ix", "iy"))).withColumn("cum", F.sum("row").over(upto("iy", "ix")))
    sat = sat.select("lid", (F.col("ix") + 1).alias("i"), (F.col("iy") + 1).alias("j"), "cum")
    asked = queries.withColumn("lid", F.explode(F.sequence(F.lit(0), F.lit(lay.agg(F.max("lid")).first()[0])))).join(edges, "lid")
    ends = asked.select("lid", "q_id", *[_spot(F.col(c), F.col(c[0] + "e")).alias(c) for c in ("xlo", "xhi", "ylo", "yhi")])
    corner = []
    for xs, sx in (("xhi", 1.0), ("xlo", -1.0)):
        for ys, sy in (("yhi", 1.0), ("ylo", -1.0)):
            for di in (0, 1):
                for dj in (0, 1):
                    wx, wy = (F.col(c + ".f") if on else 1 - F.col(c + ".f") for c, on in ((xs, di), (ys, dj)))
                    corner.append(F.struct((F.col(xs + ".i") + di).alias("i"), (F.col(ys + ".i") + dj).alias("j"), (F.lit(sx * sy) * wx * wy).alias("w")))
    looks = ends.select("lid", "q_id", F.explode(F.array(*corner)).alias("c")).select("lid", "q_id", "c.i", "c.j", "c.w")
    return looks.join(sat, ["lid", "i", "j"], "left").groupBy("lid", "q_id").agg(F.sum(F.col("w") * F.coalesce("cum", F.lit(0.0))).alias("est"))


def unmerged_search2d(hist: DataFrame, queries: DataFrame) -> DataFrame:
    """2D range counts from the cells of every file that a query meets: q_id, est. Each axis is an interval join of distinct buckets; files outside the query drop out there."""
    part = []
    for dim in "xy":
        b = marginal(hist, dim).drop("v").select("syn_id", F.col("ix").alias("i" + dim), F.col("lo").alias("b_lo"), F.col("hi").alias("b_hi"))
        width = b.agg(F.avg(F.col("b_hi") - F.col("b_lo"))).first()[0] or 1.0
        met = interval_join(b, queries.select("q_id", F.col(dim + "lo").alias("lo"), F.col(dim + "hi").alias("hi")), width, ("b_lo", "b_hi"), ("lo", "hi"))
        part.append(met.select("q_id", "syn_id", "i" + dim, ((F.least("hi", "b_hi") - F.greatest("lo", "b_lo")) / (F.col("b_hi") - F.col("b_lo"))).alias("s" + dim)))
    both = hist.select("syn_id", "ix", "iy", "v").join(part[0], ["syn_id", "ix"]).join(part[1], ["q_id", "syn_id", "iy"])
    got = both.groupBy("q_id").agg(F.sum(F.col("v") * F.col("sx") * F.col("sy")).alias("est"))
    return queries.select("q_id").join(got, "q_id", "left").select("q_id", F.coalesce("est", F.lit(0.0)).alias("est"))


def recount_error(grids: DataFrame, lay: DataFrame, points: DataFrame) -> DataFrame:
    """lid, hist_abs: mean absolute error of merged cells against a recount of the points on the same cells, empty cells included."""
    edges = stored(_by_layout(lay), "grid-edges")
    ids = F.explode(F.sequence(F.lit(0), F.lit(lay.agg(F.max("lid")).first()[0])))
    at = points.select("x", "y", ids.alias("lid")).join(edges, "lid").select("lid", _spot(F.col("x"), F.col("xe"))["i"].alias("ix"), _spot(F.col("y"), F.col("ye"))["i"].alias("iy"))
    exact = at.groupBy("lid", "ix", "iy").agg(F.count(F.lit(1)).alias("exact"))
    gap = grids.join(exact, ["lid", "ix", "iy"], "full").groupBy("lid").agg(F.sum(F.abs(F.coalesce("v", F.lit(0.0)) - F.coalesce("exact", F.lit(0)))).alias("gap"))
    cells = edges.select("lid", ((F.size("xe") - 1) * (F.size("ye") - 1)).alias("cells"))
    return gap.join(cells, "lid").select("lid", (F.col("gap") / F.col("cells")).alias("hist_abs"))


def accuracy(hist: DataFrame, points: DataFrame, queries: DataFrame, strategies: list[str], rates: list[float], training: DataFrame | None = None, runs: int = 10, panel: bool = False) -> DataFrame:
    """strategy, pct, mx, my, are, abs, n_zero[, hist_abs] of 2D range counts. ``random`` is the mean of ``runs`` seeds; ``unmerged`` has one row, at 100."""
    hist, queries = stored(hist, "grid-hist"), stored(queries, "grid-queries")
    exact = stored(es.range_exact(points, queries), "grid-exact")
    margin = stored(margins(hist), "grid-margins")
    merged = [s for s in strategies if s != "unmerged"]
    out = None
    if merged:
        lay = stored(layouts(margin, merged, rates, runs, training), "grid-layouts")
        grids = stored(merge_many(hist, margin, lay), "grid-merged")
        kinds = lay.groupBy("lid", "strategy", "pct", "seed").agg(F.max(F.when(F.col("dim") == "x", F.size("edges") - 1)).alias("mx"), F.max(F.when(F.col("dim") == "y", F.size("edges") - 1)).alias("my"))
        per = me.accuracy(answers_many(grids, lay, queries).join(exact, "q_id"), by=("lid",)).join(kinds, "lid")
        if panel:
            per = per.join(recount_error(grids, lay, points), "lid")
        more = [F.avg("hist_abs").alias("hist_abs")] if panel else []
        out = per.groupBy("strategy", "pct").agg(F.max("mx").alias("mx"), F.max("my").alias("my"), F.avg("are").alias("are"), F.avg("abs").alias("abs"), F.max("n_zero").alias("n_zero"), *more)
    if "unmerged" in strategies:
        n = {d: margin.filter(F.col("dim") == d).select(F.explode(F.array("lo", "hi")).alias("b")).distinct().count() - 1 for d in "xy"}
        one = me.accuracy(unmerged_search2d(hist, queries).join(exact, "q_id"))
        row = one.select(F.lit("unmerged").alias("strategy"), F.lit(100).alias("pct"), F.lit(n["x"]).alias("mx"), F.lit(n["y"]).alias("my"), "are", "abs", "n_zero", *([F.lit(None).cast("double").alias("hist_abs")] if panel else []))
        out = row if out is None else out.unionByName(row)
    return out
