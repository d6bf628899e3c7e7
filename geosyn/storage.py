"""Where intermediate results live: one shared folder, never a machine-local one on a cluster."""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A column that tells rows apart.
ROW_KEY = "__row"

_OWN: dict[str, str] = {}
#: Paths of stored tables, of each open :func:`swept` block.
_MADE: list[list[str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors see.

    ``spark.checkpoint.dir`` of the session is used when it is set. Where it is unset, a temporary folder is made and
    removed at exit in local mode, as in tests; on a cluster that folder would be another one on each machine, so this raises.
    """
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if conf:
        return conf.rstrip("/")
    if not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir is unset: name a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        held = tempfile.TemporaryDirectory(prefix="geosyn-")
        atexit.register(held.cleanup)
        _OWN[app] = "file://" + held.name
        spark.sparkContext.setCheckpointDir(_OWN[app])
    return _OWN[app]


def fresh_path(spark: SparkSession, tag: str) -> str:
    """A path that no other call gets. All paths of an application lie in one folder, which may be removed when it has ended."""
    path = f"{shared_dir(spark)}/geosyn/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"
    for made in _MADE:
        made.append(path)
    return path


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage of ``df`` by a Parquet table in the shared folder.

    The table outlives a lost executor, is compressed, and later readers prune its columns.
    """
    spark = df.sparkSession
    path = fresh_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def with_row_key(df: DataFrame) -> tuple[DataFrame, list[str]]:
    """The frame with :data:`ROW_KEY`, a text of its file and place in it, and its own columns. A frame that is not of Parquet files is stored first."""
    key = F.concat(F.lower(F.hex(F.xxhash64("_metadata.file_path"))), F.lit("-"), F.lpad(F.col("_metadata.row_index").cast("string"), 11, "0")).alias(ROW_KEY)
    try:
        return df.select("*", key), df.columns
    except AnalysisException:
        return stored(df, "rows").select("*", key), df.columns


def _delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def drop_stored(spark: SparkSession, *frames: DataFrame) -> None:
    """Remove tables made by :func:`stored` that nothing reads any more."""
    for df in frames:
        for path in {f.rpartition("/")[0] for f in df.inputFiles()}:
            if "/geosyn/" in path:
                _delete(spark, path)


@contextmanager
def swept(spark: SparkSession) -> Iterator[list[str]]:
    """Tables stored inside the block go at its end, unless the caller takes their paths out of the list that it gets."""
    made: list[str] = []
    _MADE.append(made)
    try:
        yield made
    finally:
        _MADE[:] = [x for x in _MADE if x is not made]
        for path in made:
            _delete(spark, path)
