"""Streams of new data files: window counts, sessions, and one partial histogram per micro-batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geosyn import workload as wl
from geosyn.storage import fresh_path


def _stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream. Timestamps without a zone are read as they are and compared in the session's zone."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    pattern, _, _ = path.rpartition("/")
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", 4).parquet(pattern).withColumn("t", F.col("ts").cast("timestamp"))


def _drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run what is there, to the end, into a Parquet sink with a checkpoint in the shared folder."""
    spark = df.sparkSession
    out = fresh_path(spark, "stream")
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", out + "-log").trigger(availableNow=True).start()
    else:
        def save(batch: DataFrame, n: int) -> None:
            batch.write.mode("overwrite").parquet(out)

        q = df.writeStream.outputMode("complete").foreachBatch(save).option("checkpointLocation", out + "-log").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def run_windows(spark: SparkSession, sf_dir: str, width: str, slide: str | None = None) -> DataFrame:
    """start, event_type, n, total: the same counts as the batch query over the same windows."""
    w = F.window("t", width, slide) if slide else F.window("t", width)
    got = _stream(spark, sf_dir).withWatermark("t", "1 hour").groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    done = _drain(got, "complete")
    return done.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("total", 3).alias("total"))


def run_sessions(spark: SparkSession, sf_dir: str, gap: str) -> DataFrame:
    """user_id, start, n for sessions of clicks and views."""
    got = _stream(spark, sf_dir).withWatermark("t", "1 hour").groupBy(F.session_window("t", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))
    done = _drain(got, "complete")
    return done.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


def ingest_stream(stream: DataFrame, target: str, buckets: int = 25, extent=(0.0, 500.0)):
    """Each micro-batch adds one partial histogram (syn_id = batch) and touches no older one. Returns the started query."""
    def build(batch: DataFrame, n: int) -> None:
        from geosyn.operators.histogram import hist1d

        pts = batch.select(F.lit(f"batch-{n:08d}").alias("file_id"), F.col("value").alias("y"))
        # a batch that is run again after a failure replaces its own part only
        hist1d(pts, "y", buckets, extent).write.mode("overwrite").parquet(f"{target}/part={n}")

    return stream.writeStream.foreachBatch(build).option("checkpointLocation", target + "-log").trigger(availableNow=True).start()


def run_synopses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """ix, v of the combined parts."""
    target = fresh_path(spark, "stream-synopses")
    ingest_stream(_stream(spark, sf_dir), target).awaitTermination()
    return spark.read.parquet(target).groupBy("ix").agg(F.sum("v").alias("v"))


def run_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_type, n after dropping repeated ids within the watermark."""
    once = _stream(spark, sf_dir).withWatermark("t", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")
    return _drain(once).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def run_layout_counts(spark: SparkSession, sf_dir: str, layout: DataFrame) -> DataFrame:
    """b_ix, n: stream rows meet a static layout of m buckets in an equi-join on bins, then add up."""
    from geosyn.storage import stored

    layout = stored(layout, "static-layout")
    width = layout.agg(F.avg(F.col("hi") - F.col("lo"))).first()[0]
    last = layout.agg(F.max("hi")).first()[0]
    dealt = layout.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    rows = _stream(spark, sf_dir).select("value", F.floor(F.col("value") / width).alias("bin"))
    inside = (F.col("value") >= F.col("lo")) & ((F.col("value") < F.col("hi")) | ((F.col("hi") == last) & (F.col("value") == last)))
    got = rows.join(dealt, "bin").filter(inside).groupBy("b_ix").agg(F.count(F.lit(1)).alias("n"))
    return _drain(got, "complete")


def late_parts(stream: DataFrame, target: str, boundary: str, buckets: int = 25, extent=(0.0, 500.0)):
    """Rows older than ``boundary`` make delta histograms of their own (syn_id late-...), as older files are never rewritten. Returns the started query."""
    def build(batch: DataFrame, n: int) -> None:
        from geosyn.operators.histogram import hist1d

        late = F.col("t") < F.lit(boundary).cast("timestamp")
        pts = batch.select(F.concat(F.when(late, F.lit("late-")).otherwise(F.lit("batch-")), F.lit(f"{n:08d}")).alias("file_id"), F.col("value").alias("y"))
        hist1d(pts, "y", buckets, extent).write.mode("overwrite").parquet(f"{target}/part={n}")

    return stream.writeStream.foreachBatch(build).option("checkpointLocation", target + "-log").trigger(availableNow=True).start()
