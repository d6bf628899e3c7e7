"""Spatial sketches of boxes over dyadic covers [ext: published AMS-type sketch of intervals and end points]."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PRIME = 2147483647
WORDS = ("II", "IE", "EI", "EE")


def coefficients(instances: int, seed: int) -> list[tuple[int, ...]]:
    """Four numbers per instance and axis from a multiplicative generator (fixed constants)."""
    out, s = [], (seed * 69621 + 17) % PRIME
    for _ in range(instances * 2):
        row = []
        for _ in range(4):
            s = (s * 48271 + 1) % PRIME
            row.append(s)
        out.append(tuple(row))
    return out


def sign(node: Column, c: tuple[int, ...]) -> Column:
    """±1 by the parity of a cubic polynomial modulo 2**31 - 1: four-wise independent."""
    v = F.lit(c[0]).cast("long")
    for k in c[1:]:
        v = F.pmod(v * node + F.lit(k), F.lit(PRIME))
    return F.lit(1) - 2 * F.pmod(v, F.lit(2))


def _plus(c: tuple[int, ...]):
    return lambda acc, node: acc + sign(node, c)


def snap(c: Column, lo: float, hi: float, levels: int, half: bool) -> Column:
    """Even units for one side and odd ones for the other, so that no end points are shared."""
    unit = F.floor((c - lo) / (hi - lo) * ((1 << (levels - 1)) - 1)).cast("long")
    return F.greatest(F.lit(0), F.least(unit, F.lit((1 << (levels - 1)) - 1))) * 2 + (1 if half else 0)


def dyadic_cover(a: Column, b: Column, levels: int) -> Column:
    """Node ids of the minimal dyadic cover of [a, b] in 2**levels units: at each level the odd left end and the even right end."""
    parts = []
    for k in range(levels + 1):
        # left end after k halvings, rounded up; right end rounded down
        lo = F.shiftright(a + F.lit((1 << k) - 1), k)
        hi = F.shiftright(b + 1, k) - 1
        base = F.lit(1 << (levels - k)).cast("long")
        parts.append(F.when((lo <= hi) & (F.pmod(lo, F.lit(2)) == 1), base + lo))
        parts.append(F.when((lo <= hi) & (F.pmod(hi, F.lit(2)) == 0) & ~((lo == hi) & (F.pmod(lo, F.lit(2)) == 1)), base + hi))
    return F.filter(F.array(*parts), lambda x: x.isNotNull())


def ancestors(p: Column, levels: int) -> Column:
    return F.array(*[F.lit(1 << (levels - k)).cast("long") + F.shiftright(p, k) for k in range(levels + 1)])


def sketch(boxes: DataFrame, domain: tuple[float, float, float, float], levels: int = 8, instances: int = 16, seed: int = 1, half: bool = False) -> DataFrame:
    """syn_id, inst, word, counter: one aggregation over all boxes of all files. Sketches of one seed, domain and size add up."""
    x0, x1, y0, y1 = domain
    e = boxes.select("file_id", *[snap(F.col(c), lo, hi, levels, half).alias(c) for c, lo, hi in (("xlo", x0, x1), ("xhi", x0, x1), ("ylo", y0, y1), ("yhi", y0, y1))])
    e = e.select("file_id", *[dyadic_cover(F.col(d + "lo"), F.col(d + "hi"), levels).alias(d + "i") for d in "xy"], *[F.concat(ancestors(F.col(d + "lo"), levels), ancestors(F.col(d + "hi"), levels)).alias(d + "e") for d in "xy"])
    co = coefficients(instances, seed)
    cols = []
    for t in range(instances):
        for d, c in (("x", co[2 * t]), ("y", co[2 * t + 1])):
            for kind in "ie":
                cols.append(F.aggregate(F.col(d + kind), F.lit(0).cast("long"), _plus(c)).alias(f"{d}{kind}{t}"))
    s = e.select("file_id", *cols)
    sums = [F.sum(F.col(f"x{a.lower()}{t}") * F.col(f"y{b.lower()}{t}")).alias(f"{a}{b}{t}") for t in range(instances) for a, b in WORDS]
    got = s.groupBy("file_id").agg(*sums)
    rows = F.explode(F.array(*[F.struct(F.lit(t).alias("inst"), F.lit(w).alias("word"), F.col(f"{w}{t}").alias("counter")) for t in range(instances) for w in WORDS]))
    # the hash family goes with the counters, also through Parquet
    family = {"syn_type": "sketch", "seed": seed, "levels": levels, "instances": instances, "domain": list(domain), "half": half}
    return got.select(F.col("file_id").alias("syn_id"), rows.alias("r")).select("syn_id", "r.inst", "r.word", F.col("r.counter").alias("counter", metadata=family))


def combine_sketches(*sketches: DataFrame) -> DataFrame:
    """Counters of all files of all frames added up. Frames of different hash families are refused: their sum would mean nothing."""
    families = [df.schema["counter"].metadata for df in sketches]
    for other in families[1:]:
        if families[0].get("half") != other.get("half"):
            raise ValueError("sketches of the two sides of a join cannot be combined")
        mergeable({"syn_type": "sketch"} | families[0], {"syn_type": "sketch"} | other)
    rows = sketches[0]
    for df in sketches[1:]:
        rows = rows.unionByName(df)
    return rows.groupBy("inst", "word").agg(F.sum("counter").alias("counter", metadata=families[0]))


def mergeable(a: dict, b: dict) -> str:
    """``full`` for equal grids or equal hash families, else ``partial`` for partitions; sketches of different families cannot be combined."""
    if a["syn_type"] != b["syn_type"]:
        raise ValueError("summaries of different types")
    keys = ("seed", "levels", "instances", "domain") if a["syn_type"] == "sketch" else ("partition_fn", "bounds")
    same = all(a.get(k) == b.get(k) for k in keys)
    if a["syn_type"] == "sketch" and not same:
        raise ValueError("sketches of different hash families cannot be combined")
    return "full" if same else "partial"


def join_est_sketch(a: DataFrame, b: DataFrame, groups: int = 4) -> DataFrame:
    """est: median over groups of mean products of opposite words / 4; err: spread of the group means over the estimate."""
    opposite = F.create_map(*[F.lit(x) for p in (("II", "EE"), ("EE", "II"), ("IE", "EI"), ("EI", "IE")) for x in p])
    r = b.select("inst", F.col("word").alias("word2"), F.col("counter").alias("counter2"))
    per = a.withColumn("word2", opposite[F.col("word")]).join(r, ["inst", "word2"]).groupBy("inst").agg((F.sum(F.col("counter") * F.col("counter2")) / 4.0).alias("z"))
    means = per.groupBy(F.pmod("inst", F.lit(groups)).alias("g")).agg(F.avg("z").alias("m"))
    return means.agg(F.median("m").alias("est"), (F.stddev_pop("m") / F.greatest(F.abs(F.median("m")), F.lit(1.0))).alias("err"))
