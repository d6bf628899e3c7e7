"""WARC files as a Spark data source: record writer, and a reader that parses headers before payloads.

Contract
    * format ``geosyn_warc``; one gzip member a record, with the member's lengths in its gzip extra field ``sl``, so that a reader
      seeks past a record that a predicate rejects without inflating its payload; members without that field are read through;
    * pushed down: equality and membership on ``record_type`` and on any header column, and bounds on ``payload_bytes``;
      what is not pushed is evaluated by Spark; option ``payload`` = false leaves payloads null and undecoded;
    * a write task makes its own files and reports them; the commit writes one manifest, so files of lost or repeated attempts are never
      read; a folder without a manifest is read as all its ``*.warc`` and ``*.warc.gz`` files; an empty folder has no rows;
    * null payload: empty; null url: no target header; header values lose line breaks; other columns are ignored.

:func:`plan_records` decides responses and revisits: of equal payloads of ``least`` bytes or more the largest page_id is the
response (rows that repeat that id are responses too), the rest revisit it; rows with a null id are never pointed at unless all are null.
"""

from __future__ import annotations

import gzip
import json
import struct
import zlib
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual, WriterCommitMessage

from geosyn.storage import stored

SCHEMA = "page_id long, target_uri string, record_type string, payload_digest string, payload_bytes long, refers_to long, payload binary, file string, offset long"
#: Fixed values of the format.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
MANIFEST = "_geosyn_manifest.json"
HEADERS = {"WARC-Type": "record_type", "WARC-Target-URI": "target_uri"}
ROLL_BYTES = 64 << 20


def _fs(path: str):
    from pyarrow import fs

    if path.startswith("file:"):
        path = "file://" + path[5:].lstrip("/").join(["/", ""])
    return fs.FileSystem.from_uri(path)


def member(data: bytes, level: int = 1) -> bytes:
    """One gzip member whose extra field ``sl`` has its compressed and uncompressed lengths."""
    deflate = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = deflate.compress(data) + deflate.flush()
    total = 10 + 2 + 4 + 16 + len(body) + 8
    head = b"\x1f\x8b\x08\x04\0\0\0\0\0\xff" + struct.pack("<H", 20) + b"sl" + struct.pack("<H", 16) + struct.pack("<QQ", total, len(data))
    return head + body + struct.pack("<II", zlib.crc32(data), len(data) & 0xFFFFFFFF)


def record(page_id, url, record_type: str, digest: str, size: int, refers_to, payload: bytes) -> bytes:
    lines = ["WARC/1.1", f"WARC-Type: {record_type}", "WARC-Date: 1970-01-01T00:00:00Z"]
    if page_id is not None:
        lines.append(f"WARC-Record-ID: <urn:page:{page_id}>")
    if url is not None:
        lines.append("WARC-Target-URI: " + " ".join(url.splitlines()))
    lines += [f"WARC-Payload-Digest: sha1:{digest}", f"X-Payload-Bytes: {size}", "Content-Type: text/html"]
    if record_type == "revisit":
        lines.append(f"WARC-Profile: {PROFILE}")
        if refers_to is not None:
            lines.append(f"WARC-Refers-To: <urn:page:{refers_to}>")
    body = payload if record_type == "response" else b""
    lines.append(f"Content-Length: {len(body)}")
    return "\r\n".join(lines).encode("utf-8", "surrogatepass") + b"\r\n\r\n" + body + b"\r\n\r\n"


def parse_header(head: bytes) -> dict[str, str]:
    out = {}
    for line in head.decode("utf-8", "replace").split("\r\n")[1:]:
        k, _, v = line.partition(":")
        out[k.strip().lower()] = v.strip()
    return out


def _page(value: str | None) -> int | None:
    tail = (value or "").rstrip(">").rpartition(":")[2]
    return int(tail) if tail.lstrip("-").isdigit() else None


class _Written(WriterCommitMessage):
    def __init__(self, files: list[str]):
        self.files = files


class _Writer(DataSourceWriter):
    def __init__(self, options: dict, schema, overwrite: bool):
        self.path, self.names = options["path"].rstrip("/"), schema.names
        fs, root = _fs(self.path)
        fs.create_dir(root, recursive=True)

    def write(self, rows: Iterator) -> WriterCommitMessage:
        from pyspark import TaskContext

        fs, root = _fs(self.path)
        task, files, out, size = TaskContext.get().taskAttemptId(), [], None, 0
        for row in rows:
            if out is None or size > ROLL_BYTES:
                if out is not None:
                    out.close()
                name = f"part-{task:08d}-{len(files):04d}.warc.gz"
                out, size = fs.open_output_stream(f"{root}/{name}", compression=None), 0
                files.append(name)
            data = member(record(*(row[c] for c in ("page_id", "target_uri", "record_type", "payload_digest", "payload_bytes", "refers_to")), bytes(row["payload"] or b"")))
            out.write(data)
            size += len(data)
        if out is not None:
            out.close()
        return _Written(files)

    def commit(self, messages: list) -> None:
        fs, root = _fs(self.path)
        with fs.open_output_stream(f"{root}/{MANIFEST}", compression=None) as out:
            out.write(json.dumps(sorted(f for m in messages if m for f in m.files)).encode())

    def abort(self, messages: list) -> None:
        fs, root = _fs(self.path)
        for m in messages:
            for f in m.files if m else ():
                fs.delete_file(f"{root}/{f}")


class _File(InputPartition):
    def __init__(self, name: str):
        super().__init__(name)
        self.name = name


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options["path"].rstrip("/")
        self.payload = options.get("payload", "true").lower() != "false"
        self.tests: list[tuple[str, str, object]] = []

    def pushFilters(self, filters: list) -> Iterator:
        ops = {EqualTo: "eq", In: "in", GreaterThan: "gt", GreaterThanOrEqual: "ge", LessThan: "lt", LessThanOrEqual: "le"}
        for f in filters:
            kind, column = ops.get(type(f)), getattr(f, "attribute", ("",))[0]
            if kind and (column == "payload_bytes" or kind in ("eq", "in") and column in ("record_type", "target_uri", "page_id", "refers_to", "payload_digest")):
                self.tests.append((column, kind, f.value))
            else:
                yield f

    def partitions(self) -> list:
        from pyarrow import fs as pafs

        fs, root = _fs(self.path)
        if fs.get_file_info(f"{root}/{MANIFEST}").type == pafs.FileType.File:
            with fs.open_input_stream(f"{root}/{MANIFEST}", compression=None) as f:
                names = json.loads(f.read())
        else:
            found = fs.get_file_info(pafs.FileSelector(root, allow_not_found=True))
            names = sorted(x.base_name for x in found if x.base_name.endswith((".warc", ".warc.gz")))
        return [_File(n) for n in names] or [_File("")]

    def _wanted(self, row: dict) -> bool:
        for column, kind, value in self.tests:
            x = row[column]
            if x is None:
                return False
            if not {"eq": x == value, "in": kind == "in" and x in value, "gt": kind == "gt" and x > value, "ge": kind == "ge" and x >= value, "lt": kind == "lt" and x < value, "le": kind == "le" and x <= value}[kind]:
                return False
        return True

    def _columns(self, head: bytes) -> tuple[dict, int]:
        h = parse_header(head)
        n = int(h.get("content-length", 0))
        row = {"page_id": _page(h.get("warc-record-id")), "target_uri": h.get("warc-target-uri"), "record_type": h.get("warc-type"), "payload_digest": h.get("warc-payload-digest", "").removeprefix("sha1:") or None, "payload_bytes": int(h.get("x-payload-bytes", n)), "refers_to": _page(h.get("warc-refers-to"))}
        return row, n

    def read(self, partition: _File) -> Iterator[tuple]:
        if not partition.name:
            return
        fs, root = _fs(self.path)
        with fs.open_input_file(f"{root}/{partition.name}") as f:
            for row, payload, offset in (self._members if partition.name.endswith(".gz") else self._plain)(f, f.size()):
                yield (*row.values(), payload, partition.name, offset)

    def _members(self, f, end: int) -> Iterator:
        at = 0
        while at < end:
            f.seek(at)
            chunk = f.read(4096)
            skip = None
            if chunk[3] & 4 and chunk[12:14] == b"sl":
                skip = struct.unpack_from("<Q", chunk, 16)[0]
            inflate, data, used = zlib.decompressobj(31), b"", 0
            while b"\r\n\r\n" not in data:
                if inflate.unconsumed_tail:
                    data += inflate.decompress(inflate.unconsumed_tail, 4096)
                    continue
                if used:
                    chunk = f.read(4096)
                if not chunk:
                    return
                used += len(chunk)
                data += inflate.decompress(chunk, 4096)
            head, _, rest = data.partition(b"\r\n\r\n")
            row, n = self._columns(head)
            wanted = self._wanted(row)
            payload = None
            if wanted and self.payload or skip is None:
                parts, have = [rest], len(rest)
                tail = inflate.unconsumed_tail
                while not inflate.eof and (skip is None or have < n):
                    more = tail or f.read(1 << 16)
                    if not more:
                        break
                    tail = b""
                    if not more:
                        break
                    got = inflate.decompress(more)
                    if more is not tail:
                        used += 0
                    parts.append(got)
                    have += len(got)
                payload = b"".join(parts)[:n]
                if skip is None:
                    skip = f.tell() - len(inflate.unused_data) - at
            if wanted:
                yield row, payload if self.payload and row["record_type"] != "revisit" else None, at
            at += skip

    def _plain(self, f, end: int) -> Iterator:
        at = 0
        while at < end:
            f.seek(at)
            data = b""
            while b"\r\n\r\n" not in data:
                more = f.read(4096)
                if not more:
                    return
                data += more
            head = data.partition(b"\r\n\r\n")[0]
            row, n = self._columns(head)
            if self._wanted(row):
                payload = None
                if self.payload and row["record_type"] != "revisit":
                    f.seek(at + len(head) + 4)
                    payload = f.read(n)
                yield row, payload, at
            at += len(head) + 4 + n + 4


class WarcSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "geosyn_warc"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return _Writer(dict(self.options), schema, overwrite)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WarcSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")


def plan_records(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", body_col: str = "html", least: int = 1000) -> DataFrame:
    """A row a page with the writer's columns. Payloads stay in place while the repeated digests fit a broadcast; else they move once."""
    body = F.encode(F.coalesce(F.col(body_col), F.lit("")), "UTF-8")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("target_uri"), body.alias("payload"))
    rows = rows.select("*", F.octet_length("payload").cast("long").alias("payload_bytes"), F.sha1("payload").alias("payload_digest"))
    keys = stored(rows.select("page_id", "payload_digest", "payload_bytes").filter(F.col("payload_bytes") >= least), "warc-keys")
    groups = keys.groupBy("payload_digest").agg(F.max("page_id").alias("last"), F.count(F.lit(1)).alias("n")).filter("n > 1").select(F.col("payload_digest").alias("g_digest"), "last")
    groups = stored(groups, "warc-groups")
    joined = rows.join(groups, (rows["payload_digest"] == F.col("g_digest")) & (rows["payload_bytes"] >= least), "left")
    again = F.col("last").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("last"))
    return joined.select(
        "page_id", "target_uri", F.when(again, "revisit").otherwise("response").alias("record_type"), "payload_digest", "payload_bytes", F.when(again, F.col("last")).alias("refers_to"), F.when(~again, F.col("payload")).alias("payload"), F.lit(None).cast("string").alias("file"), F.lit(None).cast("long").alias("offset")
    )


def write_warc(records: DataFrame, path: str) -> None:
    register(records.sparkSession)
    records.write.format("geosyn_warc").mode("append").option("path", path).save()


def read_warc(spark: SparkSession, path: str, payload: bool = True) -> DataFrame:
    register(spark)
    return spark.read.format("geosyn_warc").option("path", path).option("payload", str(payload).lower()).load()
