"""Geometric histograms of boxes and the join size they give [ext: formulas of the published rectangle-join histogram]."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosyn.operators.rangejoin import box_join, interval_join


def geom_hist(boxes: DataFrame, domain: tuple[float, float, float, float], res: tuple[int, int]) -> DataFrame:
    """syn_id, ix, iy, c, o, h, v on a grid over ``domain`` (x0, x1, y0, y1): corners, covered share, and edge lengths over cell sides.

    A box is sent to the cells that it meets; values are sums per cell with partial aggregation.
    """
    x0, x1, y0, y1 = domain
    rx, ry = res
    cw, ch = (x1 - x0) / rx, (y1 - y0) / ry

    def at(c, base, step, n):
        return F.greatest(F.lit(0), F.least(F.floor((c - base) / step), F.lit(n - 1))).cast("int")

    dealt = boxes.select("file_id", "xlo", "xhi", "ylo", "yhi", F.explode(F.sequence(at(F.col("xlo"), x0, cw, rx), at(F.col("xhi"), x0, cw, rx))).alias("ix"))
    dealt = dealt.withColumn("iy", F.explode(F.sequence(at(F.col("ylo"), y0, ch, ry), at(F.col("yhi"), y0, ch, ry))))
    cx0, cy0 = F.lit(x0) + F.col("ix") * cw, F.lit(y0) + F.col("iy") * ch
    ow = F.greatest(F.lit(0.0), F.least(F.col("xhi"), cx0 + cw) - F.greatest(F.col("xlo"), cx0))
    oh = F.greatest(F.lit(0.0), F.least(F.col("yhi"), cy0 + ch) - F.greatest(F.col("ylo"), cy0))
    one = lambda cond: F.when(cond, 1).otherwise(0)
    in_x = [one(at(F.col(c), x0, cw, rx) == F.col("ix")) for c in ("xlo", "xhi")]
    in_y = [one(at(F.col(c), y0, ch, ry) == F.col("iy")) for c in ("ylo", "yhi")]
    corners = (in_x[0] + in_x[1]) * (in_y[0] + in_y[1])
    per = dealt.select(F.col("file_id").alias("syn_id"), "ix", "iy", corners.alias("c"), (ow * oh / (cw * ch)).alias("o"), ((in_y[0] + in_y[1]) * ow / cw).alias("h"), ((in_x[0] + in_x[1]) * oh / ch).alias("v"))
    return per.groupBy("syn_id", "ix", "iy").agg(F.sum("c").cast("double").alias("c"), F.sum("o").alias("o"), F.sum("h").alias("h"), F.sum("v").alias("v"))


def merge_geom(hist: DataFrame) -> DataFrame:
    """Sources on one grid: all four statistics add up. ix, iy, c, o, h, v."""
    return hist.groupBy("ix", "iy").agg(*[F.sum(s).alias(s) for s in "cohv"])


def join_est_geom(a: DataFrame, b: DataFrame) -> DataFrame:
    """Estimated pairs of overlapping boxes from two merged histograms of one grid: the four corners of an overlap are a corner
    inside the other box or a crossing of edges."""
    r = b.select("ix", "iy", *[F.col(s).alias(s + "2") for s in "cohv"])
    got = a.join(r, ["ix", "iy"]).agg(F.sum((F.col("c") * F.col("o2") + F.col("o") * F.col("c2") + F.col("h") * F.col("v2") + F.col("v") * F.col("h2")) / 4.0).alias("est"))
    return got.select(F.coalesce("est", F.lit(0.0)).alias("est"))


def regrid_geom(hist: DataFrame, src: tuple[float, float, float, float, int, int], tgt: tuple[float, float, float, float, int, int]) -> DataFrame:
    """A merged geometric histogram on another uniform grid: corners as counts, shares and edges scaled by overlap and target. ix, iy, c, o, h, v."""
    x0, x1, y0, y1, rx, ry = src
    u0, u1, w0, w1, tx, ty = tgt
    cw, ch, tw, th = (x1 - x0) / rx, (y1 - y0) / ry, (u1 - u0) / tx, (w1 - w0) / ty
    sx0, sy0 = F.lit(x0) + F.col("ix") * cw, F.lit(y0) + F.col("iy") * ch
    hit = lambda lo, hi, base, step, n: F.sequence(F.greatest(F.lit(0), F.floor((lo - base) / step)).cast("int"), F.greatest(F.lit(0), F.least(F.ceil((hi - base) / step) - 1, F.lit(n - 1))).cast("int"))
    dealt = hist.filter((sx0 < u1) & (sx0 + cw > u0) & (sy0 < w1) & (sy0 + ch > w0)).withColumn("jx", F.explode(hit(sx0, sx0 + cw, u0, tw, tx)))
    dealt = dealt.withColumn("jy", F.explode(hit(sy0, sy0 + ch, w0, th, ty)))
    gx0, gy0 = F.lit(u0) + F.col("jx") * tw, F.lit(w0) + F.col("jy") * th
    ow = F.least(sx0 + cw, gx0 + tw) - F.greatest(sx0, gx0)
    oh = F.least(sy0 + ch, gy0 + th) - F.greatest(sy0, gy0)
    per = dealt.filter((ow > 0) & (oh > 0)).select(F.col("jx").alias("ix"), F.col("jy").alias("iy"), (F.col("c") * ow * oh / (cw * ch)).alias("c"), (F.col("o") * ow * oh / (tw * th)).alias("o"), (F.col("h") * (oh / ch) * (ow / tw)).alias("h"), (F.col("v") * (ow / cw) * (oh / th)).alias("v"))
    return merge_geom(per)


def combine_geom(geoms: DataFrame, covered: DataFrame, domain: tuple[float, float, float, float], res: int, regions: int, strategy: str = "data_driven") -> DataFrame:
    """Merged geometric histograms of ``regions`` adjacent regions along x, with columns per region in proportion to the data they cover.

    covered: file ranges (syn_id, lo, hi, n_items). Cells of the covered domains are merged by the count-histogram alignment, and every
    region is rebuilt on a uniform grid of its own; rows of cells stay those of the sources. Returns region, ix, iy, xlo, xhi, c, o, h, v.
    """
    from geosyn.operators.align import align
    from geosyn.storage import stored

    x0, x1, _, _ = domain
    cw = (x1 - x0) / res
    files = covered.select("syn_id", F.lit(0).alias("ix"), "lo", "hi", F.col("n_items").alias("v"))
    layout = stored(align(files, regions, strategy).select(F.col("b_ix").alias("region"), F.col("lo").alias("r_lo"), F.col("hi").alias("r_hi")), "regions")
    width = covered.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0] or 1.0
    over = F.least("hi", "r_hi") - F.greatest("lo", "r_lo")
    share = interval_join(files, layout, width, ("lo", "hi"), ("r_lo", "r_hi")).groupBy(F.col("region").alias("s_region")).agg(F.sum(F.col("v") * over / (F.col("hi") - F.col("lo"))).alias("share"))
    total = share.agg(F.sum("share").alias("total"))
    sized = layout.join(share, F.col("region") == F.col("s_region"), "left").join(F.broadcast(total))  # regions rows and one
    sized = sized.withColumn("columns", F.greatest(F.lit(1), F.round(F.coalesce(res * F.col("share") / F.col("total"), F.lit(0.0))).cast("int")))
    step = (F.col("r_hi") - F.col("r_lo")) / F.col("columns")
    cols = sized.withColumn("col", F.explode(F.sequence(F.lit(0), F.col("columns") - 1))).select("region", "col", (F.col("r_lo") + F.col("col") * step).alias("xlo"), (F.col("r_lo") + (F.col("col") + 1) * step).alias("xhi"))
    src = geoms.sparkSession.range(res).select(F.col("id").cast("int").alias("ix"), (F.lit(x0) + F.col("id") * cw).alias("s_lo"), (F.lit(x0) + (F.col("id") + 1) * cw).alias("s_hi"))
    met = interval_join(src, cols, cw, ("s_lo", "s_hi"), ("xlo", "xhi")).withColumn("ow", F.least("s_hi", "xhi") - F.greatest("s_lo", "xlo"))
    part, whole = F.col("ow") / cw, F.col("ow") / (F.col("xhi") - F.col("xlo"))
    per = merge_geom(geoms).join(met, "ix").groupBy("region", F.col("col").alias("t_ix"), "iy", "xlo", "xhi")
    sums = per.agg(F.sum(F.col("c") * part).alias("c"), F.sum(F.col("o") * whole).alias("o"), F.sum(F.col("h") * whole).alias("h"), F.sum(F.col("v") * part).alias("v"))
    return sums.withColumnRenamed("t_ix", "ix").select("region", "ix", "iy", "xlo", "xhi", "c", "o", "h", "v")


def covered_ranges(boxes: DataFrame) -> DataFrame:
    """syn_id, lo, hi, n_items of each file along x."""
    return boxes.groupBy(F.col("file_id").alias("syn_id")).agg(F.min("xlo").alias("lo"), F.max("xhi").alias("hi"), F.count(F.lit(1)).alias("n_items"))


def join_est_regions(a: DataFrame, b: DataFrame) -> DataFrame:
    """Estimated pairs of overlapping boxes for every pair of regions of two combined histograms: region_a, region_b, est.

    The columns of the two sides differ, so both are cut to the pieces of their overlay: corners and vertical edges shrink with a piece, shares and
    horizontal edges over the width do not. One equi-join on rows and bins of x.
    """
    width = a.agg(F.avg(F.col("xhi") - F.col("xlo"))).first()[0] or 1.0
    r = b.select("iy", F.col("region").alias("region_b"), F.col("xlo").alias("b_lo"), F.col("xhi").alias("b_hi"), *[F.col(s).alias(s + "2") for s in "cohv"])
    met = interval_join(a.withColumnRenamed("region", "region_a"), r, width, ("xlo", "xhi"), ("b_lo", "b_hi"), on=("iy",))
    piece = F.least("xhi", "b_hi") - F.greatest("xlo", "b_lo")
    pa, pb = piece / (F.col("xhi") - F.col("xlo")), piece / (F.col("b_hi") - F.col("b_lo"))
    one = (F.col("c") * pa * F.col("o2") + F.col("o") * F.col("c2") * pb + F.col("h") * F.col("v2") * pb + F.col("v") * pa * F.col("h2")) / 4.0
    return met.groupBy("region_a", "region_b").agg(F.sum(one).alias("est"))


def join_exact(a: DataFrame, b: DataFrame, cell: tuple[float, float]) -> DataFrame:
    left = a.select(*[F.col(c).alias("a_" + c) for c in ("xlo", "xhi", "ylo", "yhi")])
    right = b.select(*[F.col(c).alias("b_" + c) for c in ("xlo", "xhi", "ylo", "yhi")])
    return box_join(left, right, cell).agg(F.count(F.lit(1)).alias("exact"))
