"""Stand-in data sets and query sets, by arithmetic that SQL engines share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pts_events(spark: SparkSession, sf_dir: str, files: int | str = 8) -> DataFrame:
    """file_id, id, x (hours since the start), y (value). files: a number of parts, ``day`` or ``type``."""
    e = read_table(spark, sf_dir, "events").filter("ts IS NOT NULL AND value IS NOT NULL AND NOT isnan(value)")
    x = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', ts)") / F.lit(3.6e9)
    file = {"day": F.date_format("ts", "yyyy-MM-dd"), "type": F.col("event_type")}.get(files) if isinstance(files, str) else F.pmod("event_id", F.lit(files)).cast("string")
    return e.select(file.alias("file_id"), F.col("event_id").alias("id"), x.alias("x"), F.col("value").alias("y"))


def pts_lineitem(spark: SparkSession, sf_dir: str, files: int = 20) -> DataFrame:
    t = read_table(spark, sf_dir, "lineitem")
    x = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1995-01-01 00:00:00', l_shipdate)") / F.lit(8.64e10)
    return t.select(F.pmod("l_orderkey", F.lit(files)).cast("string").alias("file_id"), F.col("l_orderkey").alias("id"), x.alias("x"), F.col("l_extendedprice").alias("y"))


def rect_dwell(spark: SparkSession, sf_dir: str, event_type: str, files: int | str = "day") -> DataFrame:
    """file_id, id, xlo, xhi, ylo, yhi: a box an event."""
    e = read_table(spark, sf_dir, "events").filter(F.col("event_type") == event_type)
    x = F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', ts)") / F.lit(3.6e9)
    file = F.date_format("ts", "yyyy-MM-dd") if files == "day" else F.pmod("event_id", F.lit(files)).cast("string")
    return e.select(file.alias("file_id"), F.col("event_id").alias("id"), x.alias("xlo"), (x + 2 + F.pmod("event_id", F.lit(5))).alias("xhi"), F.col("value").alias("ylo"), (F.col("value") + 5 + F.pmod("user_id", F.lit(20))).alias("yhi"))


def _u(q, prime: int):
    return F.pmod(q * prime, F.lit(10007)) / F.lit(10007.0)


def uniform_queries(spark: SparkSession, count: int, xlo: float, xhi: float, ylo: float, yhi: float) -> DataFrame:
    """q_id, xlo, xhi, ylo, yhi spread evenly over a box, with widths up to a third of it."""
    q = F.col("id")
    w, h = xhi - xlo, yhi - ylo
    x0, y0 = F.lit(xlo) + _u(q, 7919) * (w * 2 / 3), F.lit(ylo) + _u(q, 6271) * (h * 2 / 3)
    return spark.range(count).select(q.alias("q_id"), x0.alias("xlo"), (x0 + (_u(q, 4001) + 0.01) * (w / 3.03)).alias("xhi"), y0.alias("ylo"), (y0 + (_u(q, 9173) + 0.01) * (h / 3.03)).alias("yhi"))


#: The domain of ``pts_events`` for query sets.
DOMAIN = (0.0, 720.0, 0.0, 500.0)


def q_uniform(spark: SparkSession, count: int = 200) -> DataFrame:
    return uniform_queries(spark, count, *DOMAIN)


def q_hot(spark: SparkSession, count: int = 200) -> DataFrame:
    x0, x1, y0, y1 = DOMAIN
    return uniform_queries(spark, count, x0 + 0.2 * (x1 - x0), x0 + 0.3 * (x1 - x0), y0 + 0.02 * (y1 - y0), y0 + 0.12 * (y1 - y0))


def q_train(queries: DataFrame) -> DataFrame:
    return queries.filter("q_id % 43 = 0")


def axis(queries: DataFrame, dim: str) -> DataFrame:
    return queries.select("q_id", F.col(dim + "lo").alias("lo"), F.col(dim + "hi").alias("hi"))
