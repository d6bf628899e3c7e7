import numpy as np
import pytest
from pyspark.sql import functions as F

from geosyn import workload as wl
from geosyn.operators import geometric as ge
from geosyn.operators import histogram as hi
from geosyn.operators import rangejoin as rj
from geosyn.operators import sample as sa
from geosyn.operators import sketch as sk
from geosyn.operators import wavelet as wv
from geosyn.plans import planner as pl
from geosyn.plans.combine import combine, combine_tree
from geosyn.plans.engine import run_mixed, speedup
from geosyn.sources.store import SynopsisStore
from geosyn.storage import fresh_path


def test_mixed_engines_agree(spark, sf):
    """All day files take part; the rebuilt systems agree, the partial one answers from aligned grids of its own and comes near."""
    got = run_mixed(spark, sf, rounds=2, queries=20, res=8).toPandas()
    a, b, c = (got[got.engine == e]["total"].tolist() for e in ("lazy", "eager", "partial"))
    assert a == b and all(abs(x - y) <= 0.25 * y for x, y in zip(c, a))
    few = speedup(spark.createDataFrame(got)).toPandas().set_index("engine")["speedup"]
    assert few["partial"] == 1 and len(few) == 3


def test_packed_grid_answers_like_the_tables(spark, sf):
    """Summed-area arrays against the join of cells and queries, ends outside the domain included."""
    from geosyn.operators.estimate import range_est2d
    from geosyn.plans.combine import combine2d
    from geosyn.plans.packed import PackedGrid

    g = combine2d(hi.hist2d(wl.pts_events(spark, sf, 4), (8, 8)), (10, 12))
    q = wl.uniform_queries(spark, 60, -100.0, 900.0, -50.0, 700.0)
    want = {r["q_id"]: r["est"] for r in range_est2d(g.cells, g.xlay, g.ylay, q).collect()}
    got = {r["q_id"]: r["est"] for r in PackedGrid.of(g.cells, g.xlay, g.ylay).answer(q).collect()}
    assert got.keys() == want.keys() and np.allclose([got[k] for k in want], list(want.values()))


def test_packed_join_is_the_overlay_join(spark, sf):
    from geosyn.plans.packed import PackedGeom

    sides = []
    for kind, regions in (("click", 5), ("view", 3)):
        boxes = wl.rect_dwell(spark, sf, kind)
        sides.append(ge.combine_geom(ge.geom_hist(boxes, (0.0, 740.0, 0.0, 540.0), (12, 12)), ge.covered_ranges(boxes), (0.0, 740.0, 0.0, 540.0), 12, regions))
    want = {(r["region_a"], r["region_b"]): r["est"] for r in ge.join_est_regions(*sides).collect()}
    got = PackedGeom.of(sides[0], 12).join_sizes(PackedGeom.of(sides[1], 12))
    assert got.shape == (5, 3) and np.allclose(sum(want.values()), got.sum()) and all(abs(got[k] - v) < 1e-6 * max(1, abs(v)) for k, v in want.items())


def test_all_budgets_of_one_run_equal_single_runs(spark, sf):
    from geosyn.operators import align as al
    from geosyn.plans import grids as gr

    p = wl.pts_events(spark, sf, 4)
    m = gr.margins(hi.hist2d(p, (8, 8)))
    lay = gr.layouts(m, ["data_driven", "voptimal", "uniform"], [0.1, 0.3, 1.0]).collect()
    for dim in "xy":
        one = m.filter(F.col("dim") == dim).drop("dim")
        for r in lay:
            if r["dim"] == dim and r["pct"] < 100:
                want = [x["lo"] for x in al.align(one, r["pct"] / 100, r["strategy"]).orderBy("lo").collect()]
                assert np.allclose(r["edges"][:-1], want)


def test_unmerged_equals_all_cells(spark, sf):
    """A layout of every bound loses nothing: its answers are those of the files' own cells."""
    from geosyn.plans import grids as gr

    h = hi.hist2d(wl.pts_events(spark, sf, 3), (6, 6))
    m, q = gr.margins(h), wl.q_uniform(spark, 40)
    lay = gr.layouts(m, ["data_driven"], [1.0])
    got = {r["q_id"]: r["est"] for r in gr.answers_many(gr.merge_many(h, m, lay), lay, q).collect()}
    want = {r["q_id"]: r["est"] for r in gr.unmerged_search2d(h, q).collect()}
    assert np.allclose([got[k] for k in want], list(want.values()))


def test_catalog_caches_until_insert(spark, sf):
    p = wl.pts_events(spark, sf, 4)
    cat = pl.Catalog(spark)
    cat.insert("e", "count", hi.hist1d(p.filter("file_id < '2'"), "y", 8))
    req = pl.Request("range", "e", (10.0, 90.0), budget=12)
    one, two = cat.answer(req).first(), cat.answer(req).first()
    assert one["est"] == two["est"] and cat.made == 1 and one["err_kind"] == "beta_skew"
    cat.insert("e", "count", hi.hist1d(p.filter("file_id >= '2'"), "y", 8))
    assert cat.answer(req).first()["est"] > one["est"] and cat.made == 2


def test_choice():
    assert pl.choose(pl.Request("join", "d"), {"sketch", "sample"}) == "sketch"
    with pytest.raises(ValueError):
        pl.choose(pl.Request("groupby", "d"), {"count"})
    with pytest.raises(ValueError):
        pl.choose(pl.Request("range", "d", syn_type="sketch"), {"sketch"})


def test_store_versions_and_pruning(spark, sf):
    store = SynopsisStore(spark, fresh_path(spark, "store"))
    p = wl.pts_events(spark, sf, "day")
    assert store.index().count() == 0 and store.version() == 0
    index = hi.file_extents(p).withColumnRenamed("file_id", "syn_id")
    assert store.append("events", "count", index, hi.hist2d(p, (4, 4)), resolution=(4, 4)) == 1
    assert store.index("events", "count").count() == index.count()
    part = store.index("events", "count", 0.0, 30.0)
    assert 0 < part.count() < index.count()
    assert store.read("count", xlo=0.0, xhi=30.0).select("syn_id").distinct().count() == part.count()
    # a batch without its manifest row is not there
    hi.hist2d(p, (4, 4)).write.parquet(store.path + "/content/count/batch=half")
    assert store.read("count").agg(F.sum("v")).first()[0] == p.count() and store.bytes_on_disk() > 0


def test_tree_keeps_size_and_mass(spark, sf):
    h = hi.hist1d(wl.pts_events(spark, sf, 8), "y", 8)
    got = combine_tree(h, 10, fan_in=3)
    assert got.hist.count() == 10 and got.hist.agg(F.sum("v")).first()[0] == pytest.approx(h.agg(F.sum("v")).first()[0])
    assert combine(h, 10).report(h).first()["m"] == 10


def test_sketch_merge_is_sketch_of_union(spark, sf):
    b = wl.rect_dwell(spark, sf, "click")
    box = (0.0, 740.0, 0.0, 540.0)
    parts = sk.combine_sketches(sk.sketch(b, box, 6, 4)).orderBy("inst", "word").collect()
    whole = sk.combine_sketches(sk.sketch(b.withColumn("file_id", F.lit("all")), box, 6, 4)).orderBy("inst", "word").collect()
    assert parts == whole
    with pytest.raises(ValueError):
        sk.mergeable({"syn_type": "sketch", "seed": 1}, {"syn_type": "sketch", "seed": 2})
    assert sk.mergeable({"syn_type": "count", "bounds": [0, 1]}, {"syn_type": "count", "bounds": [0, 2]}) == "partial"


def test_point_in_interval_shares_one_node(spark):
    """The reason why the sketch's products count overlaps: a point inside an interval shares exactly one node with its cover."""
    rng = np.random.default_rng(5)
    rows = [(int(min(a, b)), int(max(a, b)), int(p)) for a, b, p in rng.integers(0, 256, (200, 3))]
    got = spark.createDataFrame(rows, "a long, b long, p long").select("a", "b", "p", F.size(F.array_intersect(sk.dyadic_cover(F.col("a"), F.col("b"), 8), sk.ancestors(F.col("p"), 8))).alias("n"))
    assert all(r["n"] == (r["a"] <= r["p"] <= r["b"]) for r in got.collect())


def test_dyadic_cover(spark):
    rows = spark.range(0, 16).select(F.col("id").alias("a")).crossJoin(spark.range(0, 16).select(F.col("id").alias("b"))).filter("a <= b")
    for r in rows.select("a", "b", sk.dyadic_cover(F.col("a"), F.col("b"), 4).alias("c")).collect():
        covered = []
        for node in r["c"]:
            level = 4 - (node.bit_length() - 1)
            k = node - (1 << (4 - level))
            covered += range(k << level, (k + 1) << level)
        assert sorted(covered) == list(range(r["a"], r["b"] + 1))


def test_haar(spark):
    x = np.random.default_rng(1).uniform(0, 9, 32)
    assert np.allclose(wv.unhaar(wv.haar(x)), x) and np.sum(wv.haar(x) ** 2) == pytest.approx(np.sum(x**2))


def test_wavelet_merge_is_linear(spark, sf):
    p = wl.pts_events(spark, sf, 4)
    h = hi.hist1d(p, "y", 16, (0.0, 500.0))
    a = {(r["cx"], r["cy"]): r["coef"] for r in wv.merge_wavelets(wv.build_wavelet(h, (16, 1), 16), 16).collect()}
    b = {(r["cx"], r["cy"]): r["coef"] for r in wv.build_wavelet(hi.hist1d(p.withColumn("file_id", F.lit("all")), "y", 16, (0.0, 500.0)), (16, 1), 16).collect()}
    assert all(a.get(k, 0.0) == pytest.approx(v) for k, v in b.items())


def test_bottom_k_merges(spark, sf):
    p = wl.pts_events(spark, sf, 4)
    whole = [r["id"] for r in p.withColumn("prio", sa.priority("id")).orderBy("prio", "id").limit(40).collect()]
    got = [r["id"] for r in sa.combine_samples(sa.uniform_sample(p, 40), 40).orderBy("prio", "id").collect()]
    assert got == whole[: len(got)] and len(got) >= 30


def test_geometric_area_kept(spark, sf):
    b = wl.rect_dwell(spark, sf, "click")
    m = ge.merge_geom(ge.geom_hist(b, (0.0, 740.0, 0.0, 540.0), (8, 8)))
    n = ge.regrid_geom(m, (0.0, 740.0, 0.0, 540.0, 8, 8), (0.0, 740.0, 0.0, 540.0, 5, 6))
    area = lambda d, c: d.agg(F.sum("o")).first()[0] * 740 * 540 / c
    assert area(n, 30) == pytest.approx(area(m, 64)) and n.agg(F.sum("c")).first()[0] == pytest.approx(m.agg(F.sum("c")).first()[0])


def test_running_sum_slabs(spark):
    df = spark.range(500).select((F.col("id") * 37 % 500).cast("double").alias("b"), F.lit(1.0).alias("x"))
    one, many = (rj.running_sum(df, "b", "x", "s", slabs=k).orderBy("b").toPandas()["s"].tolist() for k in (1, 7))
    assert one == many == [float(k + 1) for k in range(500)]


def test_box_join_counts_once(spark):
    rng = np.random.default_rng(3)
    def boxes(n, p):
        a = rng.uniform(-20, 20, (n, 2))
        s = rng.uniform(0, 9, (n, 2))
        return [(float(x), float(x + w), float(y), float(y + h)) for (x, y), (w, h) in zip(a, s)], ", ".join(f"{p}{c} double" for c in ("xlo", "xhi", "ylo", "yhi"))
    (ra, sa_), (rb, sb) = boxes(60, "a_"), boxes(50, "b_")
    want = sum(a[0] <= b[1] and b[0] <= a[1] and a[2] <= b[3] and b[2] <= a[3] for a in ra for b in rb)
    assert rj.box_join(spark.createDataFrame(ra, sa_), spark.createDataFrame(rb, sb), (3.0, 4.0)).count() == want


def test_estimates_order_like_the_method_says(spark, sf):
    """On a skewed column and hot queries, the layout that knows the workload wins over the baselines."""
    from geosyn.plans.experiments import accuracy_by_rate

    h = hi.hist1d(wl.pts_events(spark, sf, 8), "y", 16)
    q = wl.axis(wl.q_hot(spark, 430), "y")
    got = accuracy_by_rate(h, wl.pts_events(spark, sf).select("y"), q, ["query_driven", "uniform", "random"], [0.1], wl.q_train(q), runs=3).toPandas().set_index("strategy")["abs"]
    assert got["query_driven"] < got["uniform"] and got["query_driven"] < got["random"]


def test_sql_names(spark):
    from geosyn.sqlapi import register

    register(spark)
    assert spark.sql("SELECT * FROM canonical_cells(array(3D, 1D, 2D, 1D))").count() == 2
    assert spark.sql("SELECT beta_error_ratio(1D, 5D) AS r").first()["r"] == 0


def test_unequal_sketches_are_refused(spark, sf):
    """Families travel with the counters, through Parquet too."""
    boxes = wl.rect_dwell(spark, sf, "click", 4)
    one, two = (sk.sketch(boxes, (0.0, 740.0, 0.0, 540.0), 6, 4, seed=k) for k in (1, 2))
    path = fresh_path(spark, "sketch")
    one.write.parquet(path)
    again = spark.read.parquet(path)
    both = sk.combine_sketches(one, again)
    assert {(r["inst"], r["word"]): r["counter"] for r in both.collect()} == {(r["inst"], r["word"]): 2 * r["counter"] for r in sk.combine_sketches(one).collect()}
    with pytest.raises(ValueError):
        sk.combine_sketches(again, two)


def test_one_pass_ingest_equals_the_builders(spark, sf):
    from geosyn.plans.ingest import ingest

    p = wl.pts_events(spark, sf, 5)
    got = ingest(p, buckets=8, res=(6, 6), sample=20)
    key = lambda df: sorted(map(str, df.select(*sorted(df.columns)).collect()))
    assert key(got["count_y"]) == key(hi.hist1d(p, "y", 8)) and key(got["count_x"]) == key(hi.hist1d(p, "x", 8))
    assert key(got["count_2d"]) == key(hi.hist2d(p, (6, 6)))
    want = sa.uniform_sample(p, 20).drop("stratum")
    assert key(got["sample"].select(*want.columns)) == key(want)


def test_planner_answers_other_requests(spark, sf):
    """Joins, groups and clusters through the catalog, each with an error kind."""
    cat = pl.Catalog(spark)
    for kind in ("click", "view"):
        boxes = wl.rect_dwell(spark, sf, kind)
        cat.insert(kind, "geometric", ge.geom_hist(boxes, (0.0, 740.0, 0.0, 540.0), (8, 8)))
        cat.insert(kind, "sketch", sk.sketch(boxes, (0.0, 740.0, 0.0, 540.0), 8, 16, half=kind == "view"))
    exact = ge.join_exact(wl.rect_dwell(spark, sf, "click"), wl.rect_dwell(spark, sf, "view"), (8.0, 30.0)).first()[0]
    geo = cat.answer(pl.Request("join", "click", other="view")).first()
    assert abs(geo["est"] - exact) <= 0.3 * exact and geo["err"] is None
    assert cat.answer(pl.Request("join", "click", other="view", syn_type="sketch")).first()["err_kind"] == "sketch"
    p = wl.pts_events(spark, sf, 4)
    cat.insert("e", "sample", sa.uniform_sample(p, 100))
    cat.insert("e", "count", hi.hist2d(p, (8, 8)))
    groups = cat.answer(pl.Request("groupby", "e", keys=("file_id",), value="y")).collect()
    assert len(groups) == 4 and all(g["err_kind"] == "ci" and g["err"] > 0 for g in groups)
    centres = cat.answer(pl.Request("cluster", "e", budget=64, k=3)).collect()
    assert len(centres) == 3 and abs(sum(c["w"] for c in centres) - p.count()) < 1e-6 * p.count() + 1
    with pytest.raises(ValueError):
        cat.answer(pl.Request("join", "click", other="nothing"))


def test_tree_combines_all_groups_in_one_job(spark, sf):
    """Totals stay at every level, whatever the layout."""
    h = hi.hist1d(wl.pts_events(spark, sf, 30), "y", 6)
    total = h.agg(F.sum("v")).first()[0]
    for strategy in ("data_driven", "uniform", "voptimal"):
        got = combine_tree(h, 12, strategy, fan_in=8).hist
        assert got.count() <= 12 and abs(got.agg(F.sum("v")).first()[0] - total) < 1e-6 * total


def test_grid_layouts_learn_each_axis(spark, sf):
    from geosyn.plans.combine import combine2d

    h, q = hi.hist2d(wl.pts_events(spark, sf, 3), (6, 6)), wl.q_hot(spark, 20)
    g = combine2d(h, (8, 8), "query_driven", queries=q)
    assert g.xlay.count() == g.ylay.count() == 8
