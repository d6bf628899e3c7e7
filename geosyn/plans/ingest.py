"""Several kinds of summaries of new files from one pass over their rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosyn.operators.histogram import bound, bucket_of, clean, file_extents, widened
from geosyn.operators.sample import priority
from geosyn.storage import stored

KINDS = ("count_x", "count_y", "count_2d", "sample")


def ingest(points: DataFrame, kinds: tuple[str, ...] = KINDS, buckets: int = 16, res: tuple[int, int] = (16, 16), sample: int = 50) -> dict[str, DataFrame]:
    """kind → summary of every file: the frames that hist1d, hist2d and uniform_sample build, of files (file_id, id, x, y).

    The range index is a first narrow aggregate. Then each row gives one entry a kind to a single partial aggregate; of a file with N rows only those
    are candidates of the sample whose priority lies below a few times ``sample`` / N of all, and files where that is not enough take all rows.
    """
    pts = clean(points, ("x", "y"))
    ext = file_extents(pts).select(F.col("file_id").alias("e_file"), "n_items", F.col("xlo").alias("x0"), widened("xhi", "xlo").alias("x1"), F.col("ylo").alias("y0"), widened("yhi", "ylo").alias("y1"))
    ext = stored(ext, "ingest-extents")
    rx, ry = res
    none, no_y = F.lit(None).cast("long"), F.lit(None).cast("double")
    at = lambda c, n: bucket_of(F.col(c), F.col(c + "0"), F.col(c + "1"), n)
    entry = lambda kind, ix, iy, key, x, y: F.struct(F.lit(kind).alias("kind"), ix.alias("ix"), iy.alias("iy"), key.alias("key"), x.alias("px"), y.alias("py"))
    zero = F.lit(0)
    offer = {
        "count_x": entry("count_x", at("x", buckets), zero, none, no_y, no_y),
        "count_y": entry("count_y", at("y", buckets), zero, none, no_y, no_y),
        "count_2d": entry("count_2d", at("x", rx), at("y", ry), none, no_y, no_y),
        # four times the wanted rows and sixteen more: fewer than wanted are nearly impossible, and checked below
        "sample": F.when(F.col("prio") * F.col("n_items") <= F.lit((4 * sample + 16) * 4294967296), entry("sample", zero, zero, F.col("id"), F.col("x"), F.col("y"))),
    }
    rows = pts.join(ext, F.col("file_id") == F.col("e_file")).withColumn("prio", priority("id"))
    each = rows.select("file_id", F.explode(F.filter(F.array(*[offer[k] for k in kinds]), lambda e: e.isNotNull())).alias("e")).select("file_id", "e.*")
    made = stored(each.groupBy("file_id", "kind", "ix", "iy", "key", "px", "py").agg(F.count(F.lit(1)).alias("v")), "ingest-all")
    out = {}
    for kind in kinds:
        mine = made.filter(F.col("kind") == kind)
        if kind == "count_2d":
            b = lambda c, i, n: (bound(F.col(i), F.col(c + "0"), F.col(c + "1"), n).alias(c + "lo"), bound(F.col(i) + 1, F.col(c + "0"), F.col(c + "1"), n).alias(c + "hi"))
            out[kind] = mine.join(ext, F.col("file_id") == F.col("e_file")).select(F.col("file_id").alias("syn_id"), "ix", "iy", *b("x", "ix", rx), *b("y", "iy", ry), "v")
        elif kind == "sample":
            out[kind] = _sample(pts, mine, ext, sample)
        else:
            c = kind[-1]
            dense = ext.withColumn("d_ix", F.explode(F.sequence(F.lit(0), F.lit(buckets - 1))))
            got = dense.join(mine.select(F.col("file_id").alias("m_file"), F.col("ix").alias("m_ix"), "v"), (F.col("e_file") == F.col("m_file")) & (F.col("d_ix") == F.col("m_ix")), "left")
            ix = F.col("d_ix")
            out[kind] = got.select(F.col("e_file").alias("syn_id"), ix.alias("ix"), bound(ix, F.col(c + "0"), F.col(c + "1"), buckets).alias("lo"), bound(ix + 1, F.col(c + "0"), F.col(c + "1"), buckets).alias("hi"), F.coalesce("v", F.lit(0)).cast("long").alias("v"))
    return out


def _sample(pts: DataFrame, candidates: DataFrame, ext: DataFrame, size: int) -> DataFrame:
    """The ``size`` rows of smallest priority of each file. Files with too few candidates are sampled from their rows."""
    from pyspark.sql import Window

    rows = candidates.select("file_id", F.col("key").alias("id"), F.col("px").alias("x"), F.col("py").alias("y"), F.explode(F.sequence(F.lit(1), F.col("v").cast("int"))).alias("turn")).drop("turn")
    n = candidates.groupBy(F.col("file_id").alias("c_file")).agg(F.sum("v").alias("found"))
    short = ext.join(n, F.col("e_file") == F.col("c_file"), "left").filter(F.coalesce("found", F.lit(0)) < F.least(F.col("n_items"), F.lit(size))).select(F.col("e_file").alias("s_file"))
    short = stored(short, "ingest-short")
    if not short.isEmpty():
        few = pts.join(short, F.col("file_id") == F.col("s_file"), "left_semi").select("file_id", "id", "x", "y")
        rows = rows.join(short, F.col("file_id") == F.col("s_file"), "left_anti").unionByName(few)
    ranked = rows.withColumn("prio", priority("id")).withColumn("rn", F.row_number().over(Window.partitionBy("file_id").orderBy("prio", "id")))
    kept = ranked.filter(F.col("rn") <= size).drop("rn").join(ext.select("e_file", F.col("n_items").alias("big_n")), F.col("file_id") == F.col("e_file")).drop("e_file")
    return kept.withColumn("n", F.least(F.lit(size), F.col("big_n"))).withColumn("w", F.col("big_n") / F.col("n"))
