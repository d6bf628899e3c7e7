"""Alignment: from overlapping source buckets to a layout of a given number of adjacent buckets."""

from __future__ import annotations

import heapq
import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from geosyn.functions.quality import EPS, K, error_ratio_np, shapes, whole_area_np
from geosyn.operators.rangejoin import running_sum


def _adjacent(marks: DataFrame, by: tuple[str, ...], slabs: int, extra: tuple[str, ...] = ()) -> DataFrame:
    """[by,] ix, lo, hi[, extra of the left mark] from distinct marks b. With slabs, ranks come from a dealt prefix sum and neighbours from an equi-join on them."""
    if slabs <= 1:
        w = Window.partitionBy(*by).orderBy("b")
        return marks.select(*by, (F.row_number().over(w) - 1).cast("int").alias("ix"), F.col("b").alias("lo"), F.lead("b").over(w).alias("hi"), *extra).filter("hi IS NOT NULL")
    ranked = running_sum(marks.withColumn("__one", F.lit(1.0)), "b", "__one", "__rank", by, slabs)
    left = ranked.select(*by, (F.col("__rank") - 1).cast("int").alias("ix"), F.col("b").alias("lo"), *extra)
    right = ranked.select(*by, (F.col("__rank") - 2).cast("int").alias("ix"), F.col("b").alias("hi"))
    return left.join(right, [*by, "ix"]).select(*by, "ix", "lo", "hi", *extra)


def cells(bounds: DataFrame, by: tuple[str, ...] = (), slabs: int = 1) -> DataFrame:
    """Minimal adjacent ranges between all distinct bounds: [by,] ix, lo, hi. bounds: [by,] lo, hi."""
    marks = bounds.select(*by, F.col("lo").alias("b")).unionByName(bounds.select(*by, F.col("hi").alias("b"))).distinct()
    return _adjacent(marks, by, slabs)


def cell_values(hist: DataFrame, slabs: int = 1) -> DataFrame:
    """Cells with summed source density ``d``, ``v`` and the number of source buckets over them, by a sweep over bounds.

    Gaps between files are cells of no source. No range join takes place.
    """
    d = F.col("v") / (F.col("hi") - F.col("lo"))
    steps = hist.select(F.col("lo").alias("b"), d.alias("dd"), F.lit(1).alias("dn")).unionByName(hist.select(F.col("hi").alias("b"), (-d).alias("dd"), F.lit(-1).alias("dn")))
    steps = steps.groupBy("b").agg(F.sum("dd").alias("dd"), F.sum("dn").alias("dn"))
    swept = running_sum(running_sum(steps, "b", "dd", "d", slabs=slabs), "b", "dn", "n_sources", slabs=slabs)
    out = _adjacent(swept, (), slabs, ("d", "n_sources"))
    dens = F.when(F.col("n_sources") > 0, F.greatest(F.col("d"), F.lit(0.0))).otherwise(F.lit(0.0))
    return out.select("ix", "lo", "hi", dens.alias("d"), (dens * (F.col("hi") - F.col("lo"))).alias("v"), F.col("n_sources").cast("long").alias("n_sources"))


def merging_budget(n_cells: int, rate: float) -> int:
    """Buckets left at a merging rate; 1.0 keeps every cell."""
    return max(1, math.ceil(rate * n_cells - 1e-9))


# --- layouts that need no optimisation -------------------------------------------------------------------------


def align_uniform(spark: SparkSession, lo: float, hi: float, m: int) -> DataFrame:
    """b_ix, lo, hi: m ranges of equal length."""
    k = F.col("id").cast("int")
    w = (hi - lo) / m
    return spark.range(m).select(k.alias("b_ix"), (F.lit(lo) + k * w).alias("lo"), F.when(k == m - 1, F.lit(hi)).otherwise(F.lit(lo) + (k + 1) * w).alias("hi"))


def random_cuts(lo: float, hi: float, m: int, seed: int) -> list[float]:
    """m - 1 cut points of a linear congruential generator (constants fixed, so that SQL can repeat it)."""
    out, s = [], (seed * 7919 + 12345) % 2147483647
    for _ in range(m - 1):
        s = (s * 48271 + 11) % 2147483647
        out.append(lo + (hi - lo) * (s / 2147483647.0))
    return sorted(out)


def align_random(spark: SparkSession, lo: float, hi: float, m: int, seed: int) -> DataFrame:
    b = [lo, *random_cuts(lo, hi, m, seed), hi]
    return spark.createDataFrame([(k, b[k], b[k + 1]) for k in range(m)], "b_ix int, lo double, hi double")


# --- objectives of the greedy loop ---------------------------------------------------------------------------


class DataDriven:
    """weight * sum of errors + (1 - weight) * sum of density differences, per bucket.

    State of a range: which source buckets meet it and over what length. ``overlap_base``: ``target`` divides an overlap by the bucket (zero on
    the cells inside a source), ``source`` by the source bucket. ``density_scale`` = ``max`` divides densities by the largest.
    """

    def __init__(self, lo: np.ndarray, hi: np.ndarray, density: np.ndarray, shape: np.ndarray, weight: float = 0.5, overlap_base: str = "target", density_scale: str = "none"):
        self.lo, self.hi, self.shape, self.weight, self.base = lo, hi, shape, weight, overlap_base
        self.whole = whole_area_np(shape)
        self.d = density / density.max() if density_scale == "max" and len(density) and density.max() > 0 else density

    def start(self, edges: np.ndarray) -> list:
        """Source indices of each cell."""
        first = np.searchsorted(edges, self.lo)
        last = np.searchsorted(edges, self.hi)
        met: list[list[int]] = [[] for _ in range(len(edges) - 1)]
        for j, (a, b) in enumerate(zip(first, last)):
            for c in range(a, b):
                met[c].append(j)
        return [np.array(m, np.int64) for m in met]

    def join(self, a, b):
        both = np.sort(np.concatenate([a, b]), kind="stable")  # two runs: a merge
        return both[np.r_[True, both[1:] != both[:-1]]] if len(both) else both

    def parts(self, state: np.ndarray, lo: float, hi: float) -> tuple[float, float]:
        if not len(state):
            return 0.0, 0.0
        over = np.minimum(self.hi[state], hi) - np.maximum(self.lo[state], lo)
        base = hi - lo if self.base == "target" else self.hi[state] - self.lo[state]
        rho = over / base
        part = state[rho < 1]  # a source over all of the bucket adds no error
        x = float(error_ratio_np(rho[rho < 1], self.shape[part], whole=self.whole[part]).sum()) if len(part) and self.weight > 0 else 0.0
        if self.weight == 1:
            return x, 0.0
        d = np.sort(self.d[state])
        c = len(d)
        return x, float((d * (2 * np.arange(1, c + 1) - c - 1)).sum())  # all unordered pairs by sorted prefix sums

    def cost(self, state, lo: float, hi: float) -> float:
        x, y = self.parts(state, lo, hi)
        return self.weight * x + (1 - self.weight) * y


class SquaredError:
    """Length-weighted squared error of cell densities: the V-optimal measure with a constant-size state."""

    def __init__(self, edges: np.ndarray, density: np.ndarray):
        length = np.diff(edges)
        self.cells = [np.array([w, w * d, w * d * d]) for w, d in zip(length, density)]

    def start(self, edges: np.ndarray) -> list:
        return list(self.cells)

    def join(self, a, b):
        return a + b

    def cost(self, state, lo: float, hi: float) -> float:
        w, s, q = state
        return max(0.0, float(q - s * s / w)) if w > 0 else 0.0


class QueryDriven:
    """Sum over training queries of the absolute difference between bucket answers and source answers.

    Only queries with an end strictly inside a range can change with it. A range's state holds its mass and the cells it spans; the running signed
    error of every query is kept beside, so a merge is scored by the queries that it touches.
    """

    def __init__(self, edges: np.ndarray, density: np.ndarray, q_lo: np.ndarray, q_hi: np.ndarray, truth: np.ndarray | None = None):
        self.edges = edges
        self.mass = np.concatenate([[0.0], np.cumsum(density * np.diff(edges))])
        self.q_lo, self.q_hi = np.clip(q_lo, edges[0], edges[-1]), np.clip(q_hi, edges[0], edges[-1])
        exact = self._cum(self.q_hi) - self._cum(self.q_lo)
        self.truth = exact if truth is None else truth
        self.error = exact - self.truth
        self.order_lo, self.order_hi = np.argsort(self.q_lo, kind="stable"), np.argsort(self.q_hi, kind="stable")
        self.sort_lo, self.sort_hi = self.q_lo[self.order_lo], self.q_hi[self.order_hi]

    def _cum(self, x: np.ndarray) -> np.ndarray:
        return np.interp(x, self.edges, self.mass)

    def start(self, edges: np.ndarray) -> list:
        return [(k, k + 1) for k in range(len(edges) - 1)]

    def join(self, a, b):
        return a[0], b[1]

    def _ends(self, lo: float, hi: float) -> tuple[np.ndarray, np.ndarray]:
        a, b = np.searchsorted(self.sort_lo, lo, "right"), np.searchsorted(self.sort_lo, hi, "left")
        c, d = np.searchsorted(self.sort_hi, lo, "right"), np.searchsorted(self.sort_hi, hi, "left")
        return self.order_lo[a:b], self.order_hi[c:d]

    def change(self, left, right) -> dict[int, float]:
        """New minus old answer of each query with an end inside the joined range."""
        e = self.edges
        lo, mid, hi = e[left[0]], e[left[1]], e[right[1]]
        m0, m1, m2 = self.mass[left[0]], self.mass[left[1]], self.mass[right[1]]
        at_lo, at_hi = self._ends(lo, hi)

        def old(x):
            return np.where(x <= mid, m0 + (m1 - m0) * (x - lo) / (mid - lo), m1 + (m2 - m1) * (x - mid) / (hi - mid))

        new = lambda x: m0 + (m2 - m0) * (x - lo) / (hi - lo)
        out: dict[int, float] = {}
        for q, delta in zip(at_hi, new(self.q_hi[at_hi]) - old(self.q_hi[at_hi])):
            out[int(q)] = out.get(int(q), 0.0) + float(delta)
        for q, delta in zip(at_lo, new(self.q_lo[at_lo]) - old(self.q_lo[at_lo])):
            out[int(q)] = out.get(int(q), 0.0) - float(delta)
        return out

    def delta(self, left, right) -> float:
        return sum(abs(self.error[q] + c) - abs(self.error[q]) for q, c in self.change(left, right).items())

    def apply(self, left, right) -> list[int]:
        """Moves the errors; the cells in which the moved queries end."""
        moved = self.change(left, right)
        for q, c in moved.items():
            self.error[q] += c
        at = list(moved)
        ends = np.searchsorted(self.edges, np.r_[self.q_lo[at], self.q_hi[at]], "right") - 1
        return np.unique(np.clip(ends, 0, len(self.edges) - 2)).tolist()


def greedy_merge(edges: np.ndarray, m: int | list[int], objective) -> np.ndarray | dict[int, np.ndarray]:
    """Indices into ``edges`` of the m + 1 bounds that stay; for a list of budgets, those of each, from one run.

    Adjacent ranges form a linked list over arrays; candidate joins wait in a heap with a version stamp each, and an entry whose stamp is old is
    passed over. Ties go to the smaller left bound after rounding scores to nine places. A larger layout holds the bounds of every smaller one, so
    one run passes through all budgets.
    """
    n = len(edges) - 1
    wanted = sorted({m} if isinstance(m, int) else set(m), reverse=True)
    if wanted[-1] < 1:
        raise ValueError("a layout needs a bucket")
    found = {w: np.arange(n + 1) for w in wanted if w >= n}
    if wanted[-1] < n:
        state = objective.start(edges)
        local = not isinstance(objective, QueryDriven)
        cost = [objective.cost(s, edges[k], edges[k + 1]) for k, s in enumerate(state)] if local else None
        end, left, right, stamp = list(range(1, n + 1)), list(range(-1, n - 1)), [*range(1, n), -1], [0] * n

        def score(k: int) -> float:
            r = right[k]
            if local:
                return objective.cost(objective.join(state[k], state[r]), edges[k], edges[end[r]]) - cost[k] - cost[r]
            return objective.delta(state[k], state[r])

        heap = [(round(score(k), 9), k, 0) for k in range(n - 1)]
        heapq.heapify(heap)
        alive = n
        gone = [False] * n
        of_cell = list(range(n))  # a cell's range, by path halving

        def range_of(c: int) -> int:
            while of_cell[c] != c:
                of_cell[c] = of_cell[of_cell[c]]
                c = of_cell[c]
            return c

        while alive > wanted[-1]:
            _, k, version = heapq.heappop(heap)
            if gone[k] or stamp[k] != version or right[k] < 0:
                continue
            r = right[k]
            moved = [] if local else objective.apply(state[k], state[r])
            state[k] = objective.join(state[k], state[r])
            end[k], gone[r], of_cell[r] = end[r], True, k
            if local:
                cost[k] = objective.cost(state[k], edges[k], edges[end[k]])
            right[k] = right[r]
            if right[k] >= 0:
                left[right[k]] = k
            alive -= 1
            # the joined range's neighbours, and where the other ends of queries lie whose errors have moved
            again = {left[k], k}
            for c in moved:
                x = range_of(c)
                again |= {left[x], x}
            for c in sorted(again):
                if c >= 0 and right[c] >= 0:
                    stamp[c] += 1
                    heapq.heappush(heap, (round(score(c), 9), c, stamp[c]))
            if alive in wanted:
                found[alive] = np.array([*(c for c in range(n) if not gone[c]), n])
    return found[m] if isinstance(m, int) else found


def optimal_sse(edges: np.ndarray, density: np.ndarray, m: int) -> np.ndarray:
    """Exact V-optimal layout by dynamic programming, for small inputs and as a yardstick."""
    n = len(density)
    obj = SquaredError(edges, density)
    pre = np.vstack([np.zeros(3), np.cumsum(obj.cells, axis=0)])
    best = np.full((m + 1, n + 1), np.inf)
    back = np.zeros((m + 1, n + 1), int)
    best[0, 0] = 0
    for b in range(1, m + 1):
        for j in range(b, n + 1):
            for i in range(b - 1, j):
                c = best[b - 1, i] + obj.cost(pre[j] - pre[i], 0, 0)
                if c < best[b, j] - 1e-12:
                    best[b, j], back[b, j] = c, i
    cut, j = [n], n
    for b in range(m, 0, -1):
        j = back[b, j]
        cut.append(j)
    return np.array(cut[::-1])


STRATEGIES = {"align_only": 1.0, "combine75": 0.75, "combine50": 0.5, "data_driven": 0.5, "combine25": 0.25, "density_only": 0.0}


def align(hist: DataFrame, m: int | float, strategy: str = "data_driven", queries: DataFrame | None = None, k: float = K, eps: float = EPS, overlap_base: str = "target", density_scale: str = "none", weight: float | None = None, slabs: int = 1, seed: int = 0) -> DataFrame:
    """Layout b_ix, lo, hi of one axis for 1D source histograms (syn_id, ix, lo, hi, v).

    m: buckets, or a merging rate below or equal to 1.0 given as a float. ``slabs`` parts of the axis are merged side by side, each in one task with its
    share of the budget by its cells; with one slab the result is that of the plain loop. Data-driven strategies: see STRATEGIES, or ``weight``.
    """
    spark = hist.sparkSession
    marks = hist.select(F.col("lo").alias("b")).unionByName(hist.select(F.col("hi").alias("b"))).distinct()
    stats = marks.agg(F.count(F.lit(1)), F.min("b"), F.max("b")).first()
    n, lo, hi = stats[0] - 1, stats[1], stats[2]
    if n < 1:
        return spark.createDataFrame([], "b_ix int, lo double, hi double")
    m = merging_budget(n, m) if isinstance(m, float) else m
    if m < 1:
        raise ValueError("a layout needs a bucket")
    if strategy == "uniform":
        return align_uniform(spark, lo, hi, m)
    if strategy == "random":
        return align_random(spark, lo, hi, m, seed)
    if m >= n:
        return cells(hist).select(F.col("ix").alias("b_ix"), "lo", "hi")
    sources = hist.join(shapes(hist, k, eps), "syn_id").select("lo", "hi", (F.col("v") / (F.col("hi") - F.col("lo"))).alias("d"), "shape")
    cuts = [c for c in (marks.approxQuantile("b", [j / slabs for j in range(1, slabs)], 0.001) if slabs > 1 else []) if lo < c < hi]
    edges = [lo, *sorted(set(cuts)), hi]
    share = [s for s in range(len(edges) - 1)]
    # a source bucket goes to each slab that it meets, cut to it; the slabs' bounds are bounds of cells
    slab_lo, slab_hi = F.array(*[F.lit(float(e)) for e in edges[:-1]]), F.array(*[F.lit(float(e)) for e in edges[1:]])
    dealt = sources.withColumn("slab", F.explode(F.array(*[F.lit(s) for s in share]))).withColumn("s_lo", slab_lo[F.col("slab")]).withColumn("s_hi", slab_hi[F.col("slab")])
    dealt = dealt.filter((F.col("lo") < F.col("s_hi")) & (F.col("hi") > F.col("s_lo"))).select("slab", F.greatest("lo", "s_lo").alias("lo"), F.least("hi", "s_hi").alias("hi"), "d", "shape")
    use = STRATEGIES.get(strategy, 0.5) if weight is None else weight
    train = queries.select("lo", "hi").toPandas().to_numpy(float) if queries is not None else None  # the training set is a stated, small set

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        s_lo, s_hi, d, shape = (frame[c].to_numpy(float) for c in ("lo", "hi", "d", "shape"))
        e = np.unique(np.concatenate([s_lo, s_hi]))
        budget = max(1, round(m * (len(e) - 1) / n)) if slabs > 1 else m
        step = np.zeros(len(e))
        np.add.at(step, np.searchsorted(e, s_lo), d)
        np.add.at(step, np.searchsorted(e, s_hi), -d)
        density = np.maximum(np.cumsum(step)[:-1], 0)
        if strategy == "voptimal":
            obj = SquaredError(e, density)
        elif strategy == "query_driven":
            obj = QueryDriven(e, density, train[:, 0], train[:, 1])
        else:
            obj = DataDriven(s_lo, s_hi, d, shape, use, overlap_base, density_scale)
        keep = e[greedy_merge(e, budget, obj)]
        return pd.DataFrame({"slab": frame["slab"].iloc[0], "lo": keep[:-1], "hi": keep[1:]})

    merged = dealt.groupBy("slab").applyInPandas(run, "slab int, lo double, hi double")
    w = Window.orderBy("lo")  # m rows
    return merged.select((F.row_number().over(w) - 1).cast("int").alias("b_ix"), "lo", "hi")


def objective_parts(layout: DataFrame, hist: DataFrame, weight: float = 0.5, k: float = K, eps: float = EPS) -> DataFrame:
    """Error part x, density part y and the objective of a layout, with buckets and sources of a stated, small size."""
    from geosyn.operators.rangejoin import interval_join

    src = hist.join(shapes(hist, k, eps), "syn_id").select(F.col("lo").alias("s_lo"), F.col("hi").alias("s_hi"), (F.col("v") / (F.col("hi") - F.col("lo"))).alias("d"), "shape")
    width = hist.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0] or 1.0
    met = interval_join(layout, src, width, ("lo", "hi"), ("s_lo", "s_hi"))
    from geosyn.functions.quality import error_ratio

    over = F.least("hi", "s_hi") - F.greatest("lo", "s_lo")
    ranked = met.select("b_ix", "d", error_ratio(over / (F.col("hi") - F.col("lo")), "shape").alias("r"), F.row_number().over(Window.partitionBy("b_ix").orderBy("d")).alias("i"), F.count(F.lit(1)).over(Window.partitionBy("b_ix")).alias("c"))
    per = ranked.groupBy("b_ix").agg(F.sum("r").alias("x"), F.sum(F.col("d") * (2 * F.col("i") - F.col("c") - 1)).alias("y"))
    return per.agg(F.sum("x").alias("x"), F.sum("y").alias("y"), (weight * F.sum("x") + (1 - weight) * F.sum("y")).alias("objective"))
