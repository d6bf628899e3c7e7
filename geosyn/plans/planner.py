"""From a request to a summary, an answer with its quality, and hints for the exact plan."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geosyn.operators import estimate as es
from geosyn.operators.reshape import with_cell_bounds
from geosyn.plans.combine import Grid, Merged, combine, combine2d
from geosyn.storage import stored

#: Which summaries answer which request, best first.
SUPPORT = {
    "range": ("count", "sample"),
    "join": ("geometric", "sketch", "sample"),
    "groupby": ("sample",),
    "cluster": ("count", "sample"),
    "equijoin": ("sample",),
}


@dataclass(frozen=True)
class Request:
    kind: str
    dataset: str
    box: tuple[float, ...] = ()
    syn_type: str | None = None
    budget: int = 64
    strategy: str = "data_driven"
    other: str | None = None
    keys: tuple[str, ...] = ()
    value: str = "y"
    k: int = 4


def choose(request: Request, available: set[str]) -> str:
    """The named type if it can answer and is there, else the first of the table that is there."""
    if request.kind not in SUPPORT:
        raise ValueError(f"no summary answers {request.kind}")
    if request.syn_type is not None:
        if request.syn_type not in SUPPORT[request.kind] or request.syn_type not in available:
            raise ValueError(f"{request.syn_type} cannot answer {request.kind} here")
        return request.syn_type
    for t in SUPPORT[request.kind]:
        if t in available:
            return t
    raise ValueError(f"no summary of {sorted(available)} answers {request.kind}")


@dataclass
class Catalog:
    """Sources by (dataset, type), merged results by (dataset, type, budget, strategy, version). An insert makes a new version."""

    spark: SparkSession
    sources: dict[tuple[str, str], DataFrame] = field(default_factory=dict)
    versions: dict[str, int] = field(default_factory=dict)
    merged: dict[tuple, Merged | Grid] = field(default_factory=dict)
    made: int = 0

    def insert(self, dataset: str, syn_type: str, hist: DataFrame) -> None:
        key = (dataset, syn_type)
        self.sources[key] = self.sources[key].unionByName(hist) if key in self.sources else hist
        self.versions[dataset] = self.versions.get(dataset, 0) + 1
        for k in [k for k in self.merged if k[0] == dataset]:
            del self.merged[k]

    def get(self, request: Request, syn_type: str) -> Merged | Grid:
        key = (request.dataset, syn_type, request.budget, request.strategy, self.versions.get(request.dataset, 0))
        if key not in self.merged:
            src = self.sources[(request.dataset, syn_type)]
            if "iy" in src.columns:
                g = combine2d(src, request.budget, request.strategy)
                self.merged[key] = Grid(stored(g.cells, "merged"), g.xlay, g.ylay)
            else:
                c = combine(src, request.budget, request.strategy)
                self.merged[key] = Merged(stored(c.hist, "merged"), c.layout)
            self.made += 1
        return self.merged[key]

    def answer(self, request: Request) -> DataFrame:
        """The answer with its quality: est columns of the request's kind, err and err_kind.

        Ranges: q_id, est. Joins of ``dataset`` with ``other``: est. Groups: ``keys``, est_count, est_sum, est_avg. Clusters: c, x, y, w.
        err is the beta model's error ratio, an interval's half width, the spread of a sketch, or null where the summary has no error model.
        """
        kind = choose(request, {t for d, t in self.sources if d == request.dataset})
        src = self.sources[(request.dataset, kind)]
        if request.kind in ("join", "equijoin"):
            if (request.other, kind) not in self.sources:
                raise ValueError(f"{request.other} has no {kind}")
            return _joined(request, kind, src, self.sources[(request.other, kind)])
        if request.kind == "groupby":
            return es.groupby_est(src, list(request.keys), request.value).withColumnRenamed("ci_sum", "err").withColumn("err_kind", F.lit("ci"))
        if request.kind == "cluster":
            if kind == "sample":
                points = src.select("x", "y", "w")
            else:
                g = self.get(request, kind)
                points = with_cell_bounds(g.cells, g.xlay, g.ylay).select(((F.col("xlo") + F.col("xhi")) / 2).alias("x"), ((F.col("ylo") + F.col("yhi")) / 2).alias("y"), F.col("v").alias("w"))
            return es.cluster_est(points, request.k).select("*", F.lit(None).cast("double").alias("err"), F.lit("none").alias("err_kind"))
        if kind == "sample":
            q = self.spark.createDataFrame([(0, *request.box)], "q_id long, lo double, hi double")
            return es.range_est_sample(src, q).select("q_id", "est", F.col("ci").alias("err"), F.lit("ci").alias("err_kind"))
        got = self.get(request, kind)
        if isinstance(got, Grid):
            q = self.spark.createDataFrame([(0, *request.box)], "q_id long, xlo double, xhi double, ylo double, yhi double")
            out = es.range_est2d(got.cells, got.xlay, got.ylay, q)
        else:
            q = self.spark.createDataFrame([(0, *request.box)], "q_id long, lo double, hi double")
            out = es.range_est(got.hist, q)
        return out.withColumn("err_kind", F.lit("beta_skew"))


def _joined(request: Request, kind: str, a: DataFrame, b: DataFrame) -> DataFrame:
    """est, err, err_kind of a join size from two summaries of one kind."""
    from geosyn.operators import geometric as ge
    from geosyn.operators import sketch as sk

    if request.kind == "equijoin":
        return es.equijoin_est(a, b, "id").select(F.col("est_independent").alias("est"), F.lit(None).cast("double").alias("err"), F.lit("none").alias("err_kind"))
    if kind == "geometric":
        return ge.join_est_geom(ge.merge_geom(a), ge.merge_geom(b)).select("est", F.lit(None).cast("double").alias("err"), F.lit("none").alias("err_kind"))
    if kind == "sketch":
        return sk.join_est_sketch(sk.combine_sketches(a), sk.combine_sketches(b)).withColumn("err_kind", F.lit("sketch"))
    # boxes kept with one rate a side: a pair is kept with the product of both
    rate = a.agg(F.first("w")).first()[0] * b.agg(F.first("w")).first()[0]
    n = ge.join_exact(a, b, (8.0, 30.0)).withColumn("n", F.col("exact"))
    return n.select((F.col("n") * rate).alias("est"), (1.96 * rate * F.sqrt("n")).alias("err"), F.lit("ci").alias("err_kind"))


@dataclass(frozen=True)
class Hints:
    broadcast: bool
    shuffle_partitions: int
    files: tuple[str, ...]


def plan_hints(est_rows: float, row_bytes: int, index: DataFrame, lo: float, hi: float, broadcast_bytes: int = 10 << 20, partition_bytes: int = 128 << 20) -> Hints:
    """What an estimate changes in the exact plan: a broadcast only under a checked size, partitions by volume, and the files that can match."""
    size = est_rows * row_bytes
    files = tuple(r[0] for r in index.filter((F.col("f_hi") >= lo) & (F.col("f_lo") <= hi)).select("file_id").orderBy("file_id").collect())  # a row a file that the box meets
    return Hints(size <= broadcast_bytes, max(1, int(-(-size // partition_bytes))), files)


def demo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A cold and a cached answer, an answer after an insert, and the hints that follow."""
    from geosyn import workload as wl
    from geosyn.operators.histogram import file_extents, hist1d

    pts = wl.pts_events(spark, sf_dir, 8)
    cat = Catalog(spark)
    cat.insert("events", "count", hist1d(pts.filter("file_id < '4'"), "y", 16))
    req = Request("range", "events", (20.0, 80.0), budget=24, strategy="uniform")
    first, again = cat.answer(req).first(), cat.answer(req).first()
    made_before = cat.made
    cat.insert("events", "count", hist1d(pts.filter("file_id >= '4'"), "y", 16))
    after = cat.answer(req).first()
    index = file_extents(pts, ("y",)).select("file_id", F.col("ylo").alias("f_lo"), F.col("yhi").alias("f_hi"))
    hints = plan_hints(after["est"], 64, index, 20.0, 80.0)
    rows = [("first", first["est"], made_before), ("cached", again["est"], made_before), ("after_insert", after["est"], cat.made)]
    return spark.createDataFrame([(n, round(e, 4), m, hints.broadcast, len(hints.files)) for n, e, m in rows], "step string, est double, merges int, broadcast boolean, files int")
