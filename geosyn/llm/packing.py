"""Packing token pieces into fixed sequences: first-fit decreasing on a tournament tree, in randomised groups.

Contract of :func:`tokenised_pieces` and :func:`pack`
    * a document's ids are those of the tokenizer file without special tokens added, then the end id; null text is empty and
      gives the end id alone; a string of an added token in a text becomes that token's id, as in the file;
    * a document longer than a sequence is cut into full sequences and one last piece; each id lies in one piece;
    * pieces of full length are sequences of their own; the rest is packed by first-fit decreasing inside random groups of
      about ``group_pieces`` pieces; within a group ties go by (doc_id, start), nulls first;
    * repeated rows are documents of their own (their group is drawn per row); an empty table gives an empty result; no
      other columns are read.

Scale: texts are tokenised where they are read and only spans move. A group has a bounded number of pieces whatever the
key distribution, because its number is drawn at random per piece and stored before it is used, so that a
retried task sees the same groups. Token arrays are made again only by :func:`sequences`, for a sink.

The ids are those of the `tokenizers` file; words are looked up in a bounded cache, and misses are encoded from the same
vocabulary as ranks (tests hold both equal). That is several times as fast as the tokenizer file's own class.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from geosyn.storage import stored

CACHE_WORDS = 400_000


class WordIds(dict):
    """Word with its leading space → its ids as little-endian bytes; None where spaces do not part words."""

    def __init__(self, path: str):
        import tiktoken

        spec = json.load(open(path, encoding="utf-8"))
        byte_of = _byte_alphabet()
        added = spec.get("added_tokens") or []
        if any(t.get("lstrip") or t.get("rstrip") or t.get("single_word") for t in added):
            raise ValueError(f"{path}: added tokens that take their neighbours along are not handled")
        self.added = {t["content"]: np.array([t["id"]], "<u4").tobytes() for t in added}
        # the longest of those that begin at one place wins
        self.cut = re.compile("(" + "|".join(re.escape(t) for t in sorted(self.added, key=len, reverse=True)) + ")") if added else None
        ranks = {bytes(byte_of[c] for c in tok): i for tok, i in spec["model"]["vocab"].items() if all(c in byte_of for c in tok) and tok not in self.added}
        self.encoder = tiktoken.Encoding("pieces", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})

    def __missing__(self, word: str) -> bytes | None:
        bare = word[1:] if word[:1] == " " else word
        got = None if not bare or bare[0].isspace() or bare[-1].isspace() else self.encode(word)
        if len(word) < 64:
            if len(self) >= CACHE_WORDS:
                self.clear()
            self[word] = got
        return got

    def encode(self, text: str) -> bytes:
        return np.array(self.encoder.encode_ordinary(text), dtype="<u4").tobytes()

    def document(self, text: str) -> bytes:
        """Ids of a whole text. Added tokens part it, and what lies between them is encoded alone."""
        if self.cut is not None and self.cut.search(text):
            return b"".join(self.added[part] if k % 2 else self.plain(part) for k, part in enumerate(self.cut.split(text)))
        return self.plain(text)

    def plain(self, text: str) -> bytes:
        if not text:
            return b""
        words = text.split(" ")
        words[1:] = [" " + w for w in words[1:]]
        try:
            return b"".join([self[w] for w in words])
        except TypeError:  # runs of white space: the tokenizer sees them together
            return self.encode(text)


#: Fixed value: the pre-tokenizer of byte-level BPE.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


def _byte_alphabet() -> dict[str, int]:
    """Printable stand-in → byte, by the rule of byte-level BPE: printable bytes stand for themselves, the rest follow 255."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b]
    other = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(other)}


def tokenised_pieces(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 2048, end_id: int = 1, with_ids: bool = False, seed: int = 11) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, draw (a random long of the piece)[, ids array]."""
    src = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    end = np.array([end_id], dtype="<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = WordIds(tokenizer_path)
        rng = None
        for b in batches:
            at, start, length, crc, total, ids = [], [], [], [], [], []
            for k, text in enumerate(b.column(1)):
                body = ids_of.document(text.as_py() or "") + end
                n = len(body) // 4
                for s in range(0, n, limit):
                    part = body[4 * s : 4 * (s + limit)]
                    at.append(k)
                    start.append(s)
                    length.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
                    total.append(n)
                    if with_ids:
                        ids.append(np.frombuffer(part, "<u4").astype(np.int32))
            if rng is None:
                rng = np.random.default_rng([seed, crc[0] if crc else 0, len(crc)])
            cols = [b.column(0).take(pa.array(at, pa.int64())), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64()), pa.array(total, pa.int64()), pa.array(rng.integers(0, 1 << 62, len(at)))]
            yield pa.RecordBatch.from_arrays(cols + ([pa.array(ids, pa.list_(pa.int32()))] if with_ids else []), names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "draw", *(["ids"] if with_ids else [])])

    longs = [T.StructField(c, T.LongType()) for c in ("start", "length", "ids_crc32", "doc_tokens", "draw")]
    ids_field = [T.StructField("ids", T.ArrayType(T.IntegerType()))] if with_ids else []
    return src.mapInArrow(run, T.StructType([src.schema["doc_id"], *longs, *ids_field]))


def first_fit_decreasing(lengths: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each length (given in falling order). The tree's root holds the largest free space; the leftmost
    leaf with enough room is found from the root in logarithmic time."""
    width = 1
    while width < len(lengths):
        width *= 2
    room = [limit] * (2 * width)
    bins, offsets = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    for k, need in enumerate(lengths.tolist()):
        node = 1
        while node < width:
            node *= 2
            if room[node] < need:
                node += 1
        bins[k], offsets[k] = node - width, limit - room[node]
        room[node] -= need
        node //= 2
        while node:
            best = room[2 * node] if room[2 * node] >= room[2 * node + 1] else room[2 * node + 1]
            if room[node] == best:
                break
            room[node] = best
            node //= 2
    return bins, offsets


def pack(pieces: DataFrame, limit: int = 2048, group_pieces: int = 8192) -> DataFrame:
    """pieces (stored; doc_id, start, length, draw, ...) → with sequence_id and offset instead of draw."""
    n = pieces.filter(F.col("length") < limit).count()
    groups = max(1, -(-n // group_pieces))
    keep = [c for c in pieces.columns if c != "draw"]
    full = pieces.filter(F.col("length") >= limit)
    part = pieces.filter(F.col("length") < limit).withColumn("pack_group", F.pmod("draw", F.lit(groups)))

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["length", "doc_id", "start", "draw"], ascending=[False, True, True, True], kind="stable", na_position="first")
        bins, offsets = first_fit_decreasing(frame["length"].to_numpy(), limit)
        return frame.assign(sequence_id=(frame["pack_group"].to_numpy().astype(np.int64) << 32) + bins, offset=offsets)[[*keep, "sequence_id", "offset"]]

    schema = T.StructType([*(pieces.schema[c] for c in keep), T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])
    packed = part.groupBy("pack_group").applyInPandas(run, schema)
    # a full piece is a sequence: its number is unique by construction, below those of the packed groups
    alone = full.select(*keep, (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return packed.unionByName(alone)


def pack_documents(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 2048, end_id: int = 1, group_pieces: int = 8192) -> DataFrame:
    pieces = stored(tokenised_pieces(docs, tokenizer_path, id_col, text_col, limit, end_id), "pack-pieces")
    return pack(pieces, limit, group_pieces)


def sequences(pieces_with_ids: DataFrame, limit: int = 2048, pad_id: int = 0) -> DataFrame:
    """Real token rows for a sink: sequence_id, ids (padded to the limit unless the filled length is a power of two).

    ``pieces_with_ids`` is :func:`pack`'s result over stored pieces that carry ids. A sequence gathers ``limit`` ids at most.
    """
    rows = pieces_with_ids.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("parts"), F.sum("length").alias("filled"))
    ids = F.flatten(F.transform("parts", lambda p: p["ids"]))
    bare = F.pow(F.lit(2), F.round(F.log2("filled"))) == F.col("filled")
    return rows.select("sequence_id", "filled", F.when(bare, ids).otherwise(F.concat(ids, F.array_repeat(F.lit(pad_id), (limit - F.col("filled")).cast("int")))).alias("ids"))
