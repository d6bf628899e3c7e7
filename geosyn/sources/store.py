"""A store of summaries beside immutable data files: append-only Parquet, made visible by a manifest row."""

from __future__ import annotations

import uuid

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

INFO = "dataset string, syn_id string, version long, syn_type string, xlo double, xhi double, ylo double, yhi double, n_items long, partition_fn string, resolution array<int>, sample_ratio double, params map<string,string>, file_path string"
MANIFEST = "batch string, version long, dataset string, n_synopses long, n_items long"


class SynopsisStore:
    """``path``/info and ``path``/content/<type> are partitioned by batch; a batch counts from when its manifest row is there.

    Data are written first and the one-row manifest last, so readers never see half a batch, and nothing older is ever rewritten.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _read(self, part: str, schema: str | None = None) -> DataFrame | None:
        try:
            reader = self.spark.read.schema(schema) if schema else self.spark.read
            return reader.parquet(f"{self.path}/{part}")
        except AnalysisException as e:
            if e.getCondition() not in ("PATH_NOT_FOUND", "UNABLE_TO_INFER_SCHEMA"):
                raise
            return None

    def manifest(self) -> DataFrame:
        got = self._read("manifest", MANIFEST)
        return got if got is not None else self.spark.createDataFrame([], MANIFEST)

    def version(self) -> int:
        return self.manifest().agg(F.coalesce(F.max("version"), F.lit(0))).first()[0]

    def append(self, dataset: str, syn_type: str, index: DataFrame, content: DataFrame, partition_fn: str = "width", resolution=(), params: dict | None = None) -> int:
        """index: syn_id, n_items, xlo, xhi[, ylo, yhi]; content: any columns with syn_id. Returns the new version."""
        batch, version = uuid.uuid4().hex, self.version() + 1
        have = set(index.columns)
        info = index.select(
            F.lit(dataset).alias("dataset"), "syn_id", F.lit(version).cast("long").alias("version"), F.lit(syn_type).alias("syn_type"), *[(F.col(c) if c in have else F.lit(None).cast("double")).alias(c) for c in ("xlo", "xhi", "ylo", "yhi")], "n_items",
            F.lit(partition_fn).alias("partition_fn"), F.array(*[F.lit(int(r)) for r in resolution]).cast("array<int>").alias("resolution"), F.lit(None).cast("double").alias("sample_ratio"), F.create_map(*[F.lit(str(x)) for kv in (params or {"v": "1"}).items() for x in kv]).alias("params"), (F.col("file_path") if "file_path" in have else F.lit(None).cast("string")).alias("file_path"),
        )
        info.sortWithinPartitions("xlo").write.parquet(f"{self.path}/info/batch={batch}")
        content.write.parquet(f"{self.path}/content/{syn_type}/batch={batch}")
        total = index.agg(F.count(F.lit(1)), F.coalesce(F.sum("n_items"), F.lit(0))).first()
        self.spark.createDataFrame([(batch, version, dataset, total[0], total[1])], MANIFEST).coalesce(1).write.mode("append").parquet(f"{self.path}/manifest")
        return version

    def index(self, dataset: str | None = None, syn_type: str | None = None, xlo: float | None = None, xhi: float | None = None) -> DataFrame:
        """Information rows of visible batches, pruned by range: filters on flat columns reach the Parquet scan."""
        info = self._read("info")
        if info is None:
            return self.spark.createDataFrame([], INFO)
        if dataset is not None:
            info = info.filter(F.col("dataset") == dataset)
        if syn_type is not None:
            info = info.filter(F.col("syn_type") == syn_type)
        if xlo is not None:
            info = info.filter((F.col("xhi") >= xlo) & (F.col("xlo") <= xhi))
        return info.join(self.manifest().select("batch"), "batch", "left_semi")

    def read(self, syn_type: str, **box) -> DataFrame | None:
        """Content rows of one type for the summaries that the index keeps."""
        content = self._read(f"content/{syn_type}")
        if content is None:
            return None
        return content.join(self.index(syn_type=syn_type, **box).select("batch", "syn_id"), ["batch", "syn_id"], "left_semi").drop("batch")

    def bytes_on_disk(self) -> int:
        jvm, conf = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc.hadoopConfiguration()
        p = jvm.org.apache.hadoop.fs.Path(self.path)
        return p.getFileSystem(conf).getContentSummary(p).getLength()
