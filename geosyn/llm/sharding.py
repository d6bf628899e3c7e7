"""Even shards by histogram sort: exact byte counts below probes, refined until the splitters fit, then one exchange.

Contract of :func:`shard`
    * law ``bytes``: every shard's bytes are near the mean; a row weighs its text's UTF-8 bytes (null: none) plus 8;
    * the sort key holds the text's hash above a hash of the row, so equal texts lie together. A group of equal texts stays whole:
      splitters lie at edges of groups, and groups above ``group_share`` of a shard are first given to the emptiest shards. Such a group is cut
      only where no shard has room for it (up to ``slack`` of a shard above the mean), as no even sharding could then keep it whole;
    * within a shard rows are numbered from 0 in key order, then by id; repeated rows are numbered like others;
    * null ids sort first; an empty table gives an empty result; no other columns are read.

Scale: each round reads one narrow stored table (key, bytes) and sends one row a task and touched probe range to the sum. The driver holds
probes, a fixed number per splitter, and groups above the share, of which there are ``shards / group_share`` at most. Slots are numbered
in cells of the key range that hold ``rows_per_cell`` rows or so; where a cell begins is a running sum over one row a cell, by shard. Texts never
move for the decision; the exchange at the end deals narrow rows, or whole rows in :func:`write_shards`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from geosyn.llm.text import whole
from geosyn.storage import ROW_KEY, fresh_path, stored, with_row_key

#: Bits of the row's hash, the low part of a key; the text's hash has the 39 bits above.
LOW_BITS = 24
STEP = 1 << LOW_BITS
TOP = 1 << 63


def group_key(text: str, *row: str) -> Column:
    high = F.shiftrightunsigned(F.xxhash64(whole(text)), 25)
    low = F.shiftrightunsigned(F.xxhash64(*row, F.lit(7)), 64 - LOW_BITS)
    return F.shiftleft(high, LOW_BITS).bitwiseOR(low)


def sized_keys(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, size, text_crc32, key. Rows of one id and text differ in the low bits by their place in the table."""
    text = whole(text_col)
    keyed, _ = with_row_key(docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")))
    text = whole("text")
    return keyed.select("id", (F.octet_length(text) + F.lit(8)).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), group_key("text", "id", ROW_KEY).alias("key"))


def _below(keys: DataFrame, probes: np.ndarray) -> np.ndarray:
    """Exact bytes with a key below each probe (probes sorted)."""
    n = len(probes) + 1

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size = np.zeros(n, np.int64)
        for b in batches:
            np.add.at(size, np.searchsorted(probes, b.column(0).to_numpy(), side="right"), b.column(1).to_numpy())
        hit = np.flatnonzero(size)
        yield pa.RecordBatch.from_arrays([pa.array(hit), pa.array(size[hit])], names=["at", "size"])

    found = keys.select("key", "size").mapInArrow(count, "at long, size long").groupBy("at").agg(F.sum("size")).collect()  # n rows at most
    size = np.zeros(n, np.int64)
    for at, s in found:
        size[at] = s
    return np.cumsum(size)[:-1]


def splitters(keys: DataFrame, goals: np.ndarray, total: int, tolerance: float, step: int = STEP, probes_each: int = 48, max_rounds: int = 40) -> np.ndarray:
    """For each goal (rising) the multiple of ``step`` below which about so many bytes lie, found by counting rounds. The default are edges of groups of equal texts."""
    low, high = np.zeros(len(goals), np.int64), np.full(len(goals), TOP - 1, np.int64)  # bytes below low <= goal <= bytes below high
    low_bytes, high_bytes = np.zeros(len(goals)), np.full(len(goals), float(total))
    for _ in range(max_rounds):
        open_ = (high - low > step) & (np.minimum(goals - low_bytes, high_bytes - goals) > tolerance)
        if not open_.any():
            break
        probes = []
        for k in np.flatnonzero(open_):
            width = int(high[k]) - int(low[k])
            n = min(probes_each, width // step)
            cut = int(low[k]) + np.array([width * j // (n + 1) for j in range(1, n + 1)], dtype=np.int64)
            cut = cut // step * step + (step if step > 1 else 0)
            probes.append(cut[(cut > low[k]) & (cut < high[k])])
        probes = np.unique(np.concatenate(probes))
        if not len(probes):
            break
        size = _below(keys, probes)
        for k in np.flatnonzero(open_):
            inside = (probes > low[k]) & (probes < high[k])
            p, b = probes[inside], size[inside]
            at = np.searchsorted(b, goals[k], side="right")
            if at > 0:
                low[k], low_bytes[k] = p[at - 1], b[at - 1]
            if at < len(p):
                high[k], high_bytes[k] = p[at], b[at]
    return np.maximum.accumulate(np.where(goals - low_bytes <= high_bytes - goals, low, high))


def deal_groups(sizes: np.ndarray, shards: int, mean: float, slack: float) -> tuple[list[tuple[int, float, float, int]], np.ndarray]:
    """Pieces (group, from, to as shares of the group, shard) of the groups, and bytes that each shard got.

    Largest first, each into the emptiest shard. A group without room there is poured into the emptiest shards up to the mean.
    """
    load, pieces = np.zeros(shards), []
    for g in np.argsort(-sizes, kind="stable"):
        at, s = 0.0, int(load.argmin())
        if load[s] + sizes[g] <= mean * (1 + slack):
            pieces.append((int(g), 0.0, 1.0, s))
            load[s] += sizes[g]
            continue
        while at < sizes[g]:
            s = int(load.argmin())
            part = min(sizes[g] - at, max(mean - load[s], 0.001 * mean))
            pieces.append((int(g), at / sizes[g], (at + part) / sizes[g], s))
            load[s] += part
            at += part
    return pieces, load


def key_ranges(keys: DataFrame, total: int, shards: int, group_share: float, slack: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rising starts of key ranges, the shard of each range, and whether it is of a large group."""
    mean = total / shards
    large = keys.groupBy(F.shiftright("key", LOW_BITS).alias("g")).agg(F.sum("size").alias("bytes")).filter(F.col("bytes") > group_share * mean).orderBy("g").collect()  # shards / group_share rows at most
    starts = np.array([r["g"] << LOW_BITS for r in large], dtype=np.int64)
    pieces, load = deal_groups(np.array([float(r["bytes"]) for r in large]), shards, mean, slack)
    # what the shards lack is dealt by splitters among the other groups, in key order
    room = np.maximum(mean - load, 0.0)
    rest = total - int(sum(r["bytes"] for r in large))
    goals = np.cumsum(room)[:-1] * (rest / max(room.sum(), 1e-9))
    high = F.shiftright("key", LOW_BITS).isin([r["g"] for r in large]) if large else F.lit(False)
    light = stored(keys.filter(~high).select("key", "size"), "shard-light") if large else keys
    cuts = splitters(light, goals, rest, 0.002 * mean) if rest else np.zeros(shards - 1, np.int64)
    # where a large group is cut, by exact counts of its own rows
    parted = sorted({g for g, a, _, _ in pieces if a > 0})
    sizes = {g: float(large[g]["bytes"]) for g in parted}
    ahead = dict(zip(parted, np.cumsum([0.0, *sizes.values()])))
    inner = sorted((ahead[g] + a * sizes[g], g, a) for g, a, _, _ in pieces if a > 0)
    cut_at = {(g, 0.0): int(starts[g]) for g, _, _, _ in pieces}
    if inner:
        own = stored(keys.filter(F.shiftright("key", LOW_BITS).isin([large[g]["g"] for g in parted])).select("key", "size"), "shard-large")
        found = splitters(own, np.array([x[0] for x in inner]), int(sum(sizes.values())), 0.0005 * mean, 1)
        cut_at |= {(g, a): int(np.clip(c, starts[g], starts[g] + STEP - 1)) for (_, g, a), c in zip(inner, found)}
    edges = {0: None} | {int(c): None for c in cuts} | {int(s) + STEP: None for s in starts if int(s) + STEP < TOP}
    light_starts = np.array(sorted(edges), dtype=np.int64)
    out = {int(k): (int(s), False) for k, s in zip(light_starts, np.searchsorted(cuts, light_starts, side="right"))}
    out |= {cut_at[g, a]: (s, True) for g, a, _, s in pieces}
    at = sorted(out)
    return np.array(at, dtype=np.int64), np.array([out[k][0] for k in at], np.int32), np.array([out[k][1] for k in at], bool)


def shard(docs: DataFrame, shards: int = 24, id_col: str = "doc_id", text_col: str = "text", group_share: float = 0.02, slack: float = 0.02, rows_per_cell: int = 20_000) -> DataFrame:
    """id, size, text_crc32, law, shard, slot, grown_shard for every row."""
    keys = stored(sized_keys(docs, id_col, text_col), "shard-keys")
    total, n = keys.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count(F.lit(1))).first()
    starts, shard_of, heavy = key_ranges(keys, total, shards, group_share, slack) if n else (np.zeros(1, np.int64), np.zeros(1, np.int32), np.zeros(1, bool))
    # cells: hashes fill the key range evenly, and the low bits of a large group's keys do too
    bits = min(30, max(6, int(np.ceil(np.log2(max(1, n / rows_per_cell))))))
    wide, narrow = np.int64(63 - bits), np.int64(max(0, LOW_BITS - bits))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            key = b.column("key").to_numpy()
            at = np.searchsorted(starts, key, side="right") - 1
            shift = np.where(heavy[at], narrow, wide)
            cell = np.maximum(key >> shift << shift, starts[at])
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(shard_of[at]), pa.array(cell)], names=[*b.schema.names, "shard", "cell"])

    placed = stored(keys.mapInArrow(place, T.StructType([*keys.schema, T.StructField("shard", T.IntegerType()), T.StructField("cell", T.LongType())])), "shard-placed")
    before = Window.partitionBy("shard").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    cells = placed.groupBy("shard", "cell").agg(F.count(F.lit(1)).alias("rows")).select(F.col("cell").alias("c_cell"), F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("base"))
    order = Window.partitionBy("cell").orderBy("key", "id")
    return placed.join(stored(cells, "shard-cells"), F.col("cell") == F.col("c_cell")).select(
        "id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("base") + F.row_number().over(order) - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )


def write_shards(docs: DataFrame, placed: DataFrame, id_col: str = "doc_id", path: str | None = None, files_per_shard: int = 1) -> DataFrame:
    """Whole rows, one folder a shard, in one exchange by (shard, slot range); ids must be unique here."""
    spots = placed.select(F.col("id").alias("__id"), "shard", "slot")
    rows = docs.join(spots, docs[id_col].eqNullSafe(F.col("__id"))).drop("__id")
    path = path or fresh_path(docs.sparkSession, "shards")
    rows.repartitionByRange(24 * files_per_shard, "shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
    return docs.sparkSession.read.parquet(path)
