import json
import re
import zlib
from collections import defaultdict

import numpy as np
from geosyn import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from geosyn.llm import mixing as mx
from geosyn.llm import packing as pk
from geosyn.llm import sharding as sd
from geosyn.storage import stored

BPE = _tokenizer_assets.path("byte_bpe_50k.json")
ODD = [(1, None, "a"), (2, "", None), (3, " \t", "b"), (4, "one two three", "b"), (5, "x " * 40_000, "c"), (6, "tie words here", "a"), (6, "tie words here", "a"), (None, "no id", "a"), (7, "<|endoftext|> a  b\n\n c\u00a0d", "c"), (8, "\u4e2d\u6587 \U0001f600", "a")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(*r, "clash", 1.0) for r in ODD], "doc_id long, text string, source string, size string, key double")


def water(sizes, weights, share, most):
    """Targets by repeated capping."""
    total, target, open_ = share * sum(sizes), [0.0] * len(sizes), set(range(len(sizes)))
    while open_:
        left = total - sum(target[i] for i in range(len(sizes)) if i not in open_)
        level = left / sum(weights[i] for i in open_)
        full = {i for i in open_ if weights[i] * level > most * sizes[i]}
        if not full:
            for i in open_:
                target[i] = weights[i] * level
            break
        for i in full:
            target[i] = most * sizes[i]
        open_ -= full
    return target


@pytest.mark.parametrize("sizes", [[100, 100, 100], [1000, 10, 10, 500], [0, 50, 7], [5], [0, 0], [10, 900, 20, 30, 4000, 1, 77]])
def test_targets(spark, sizes):
    names = [f"s{k}" for k in range(len(sizes))]
    got = mx.source_targets(spark.createDataFrame(list(zip(names, sizes)), "source string, source_size long")).orderBy("source").toPandas()
    assert np.allclose(got["target"], water(sizes, [(3, 1, 2)[k % 3] for k in range(len(sizes))], 1.5, 2.0))


def test_mix_of_documents(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    a, b = (mx.mix(d, buckets=k).orderBy("id").toPandas() for k in (4096, 4096))
    assert a.equals(b)
    assert (a["taken"] <= 2 * a["size"]).all() and a["size"].tolist() == [len((r[0] or "").split()) for r in d.orderBy("doc_id").select("text").collect()]
    s = a.groupby("source").agg(taken=("taken", "sum"), target=("target", "first"), most=("size", "max"))
    assert ((s["taken"] - s["target"]).abs() <= s["most"]).all()


def plain_mix(docs, seed=20):
    """Sources by code point, null last; whole epochs, then a prefix of the falling keys that ends at the first document whose middle lies above the rest."""
    rows = docs.select(F.col("doc_id").alias("id"), "source", "text", mx.selection_key("doc_id", "text", seed).alias("key")).toPandas()
    rows["size"] = [len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for t in rows["text"]]
    names = sorted({s for s in rows["source"] if s is not None and s == s}) + ([None] if rows["source"].isna().any() else [])
    of = {s: rows[rows["source"].isna()] if s is None else rows[rows["source"] == s] for s in names}
    targets = water([int(of[s]["size"].sum()) for s in names], [(3, 1, 2)[k % 3] for k in range(len(names))], 1.5, 2.0)
    out = []
    for s, target in zip(names, targets):
        total = int(of[s]["size"].sum())
        epochs = int(target / total + 1e-12) if total else 0
        rest, at, open_ = target - epochs * total, 0, True
        for r in of[s].sort_values(["key", "id"], ascending=[False, True], na_position="first").itertuples():
            open_ = open_ and rest > 0 and at + r.size / 2 <= rest
            out.append((-1 if r.id != r.id else int(r.id), r.size, r.size * (epochs + open_)))
            at += r.size
    return sorted(out)


@pytest.mark.parametrize("buckets", [1, 4096])
def test_mix_against_plain_version(spark, odd, buckets):
    for d in (spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), odd):
        got = mx.mix(d, buckets=buckets).toPandas()
        assert sorted((-1 if i != i else int(i), int(s), int(t)) for i, s, t in zip(got["id"], got["size"], got["taken"])) == plain_mix(d)


def test_mix_of_repeated_rows(spark):
    """Half of the rows are one row; they are taken one by one."""
    rows = [(1, "a b c d", "s")] * 500 + [(k, f"w{k} x y z", "s") for k in range(2, 502)] + [(k, "q " * 4, "t") for k in range(502, 800)]
    got = mx.mix(spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(5)).toPandas()
    for _, g in got.groupby("source"):
        assert abs(g["taken"].sum() - g["target"].iloc[0]) <= 4 and (g["taken"] <= 2 * g["size"]).all()


def test_mix_odd_rows(odd):
    got = mx.mix(odd).toPandas()
    assert len(got) == len(ODD) and (got[got["size"] == 0]["taken"] == 0).all()
    assert mx.mix(odd.limit(0)).count() == 0


TOKENIZER = Tokenizer.from_file(BPE)


def reference_ids(text):
    return TOKENIZER.encode(text or "", add_special_tokens=False).ids + [1]


def test_word_ids_equal_the_tokenizer(spark, sf):
    ids = pk.WordIds(BPE)
    texts = [r[1] for r in ODD] + [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()] + ["a  b", " a", "b ", "\n\n x", "it's 'll  12,3 <|endoftext|>", "\u3000a \u3000", "hello <|endoftext|> world", "<|endoftext|><|endoftext|>", "a<|endoftext|>b\n <|endoftext|", " <|endoftext|>  x"]
    for t in texts:
        assert np.frombuffer(ids.document(t or ""), "<u4").tolist() + [1] == reference_ids(t)


def test_packing_round_trip(spark, odd):
    pieces = stored(pk.tokenised_pieces(odd, BPE, limit=64, with_ids=True), "t")
    got = pk.pack(pieces, 64, group_pieces=50)
    rows = got.orderBy("sequence_id", "offset").collect()
    at = defaultdict(int)
    for r in rows:
        assert r["offset"] == at[r["sequence_id"]] and zlib.crc32(np.array(r["ids"], "<u4").tobytes()) == r["ids_crc32"]
        at[r["sequence_id"]] += r["length"]
    assert max(at.values()) <= 64
    by_doc = defaultdict(list)
    for r in sorted(rows, key=lambda r: r["start"]):
        by_doc[r["doc_id"]].append(r)
    for i, t, _ in ODD:
        if i == 6:
            assert len(by_doc[6]) == 2
            continue
        assert [x for r in by_doc[i] for x in r["ids"]] == reference_ids(t)
    seq = pk.sequences(got, 64).collect()
    assert sum(r["filled"] for r in seq) == sum(r["length"] for r in rows)
    assert all(len(r["ids"]) == (r["filled"] if r["filled"] & (r["filled"] - 1) == 0 else 64) for r in seq)
    assert pk.pack_documents(odd.limit(0), BPE).count() == 0


def test_first_fit_decreasing():
    rng = np.random.default_rng(4)
    need = np.sort(rng.integers(1, 64, 400))[::-1]
    bins, offsets = pk.first_fit_decreasing(need, 64)
    room: list[int] = []
    for n, b, o in zip(need, bins, offsets):
        k = next((i for i, r in enumerate(room) if r >= n), len(room))
        if k == len(room):
            room.append(64)
        assert (b, o) == (k, 64 - room[k])
        room[k] -= n


def test_little_padding(spark, sf):
    got = pk.pack_documents(spark.read.parquet(f"{sf}/documents.parquet"), BPE).groupBy("sequence_id").agg(F.sum("length").alias("n")).toPandas()["n"]
    assert sum(0 if n & (n - 1) == 0 else 2048 - n for n in got) < 0.03 * 2048 * len(got)


def plain_shards(keys, shards, group_share=0.02, slack=0.02):
    """Shard and slot of each row by sorting everything: keys(id, size, key) as a frame. Returns also how far light splitters may differ."""
    keys = keys.assign(g=keys["key"] // sd.STEP)
    total, mean = keys["size"].sum(), keys["size"].sum() / shards
    sums = keys.groupby("g")["size"].sum()
    large = sums[sums > group_share * mean]
    load, home = [0.0] * shards, {}
    for g, size in sorted(large.items(), key=lambda x: (-x[1], x[0])):
        s = min(range(shards), key=lambda k: load[k])
        if load[s] + size <= mean * (1 + slack):
            home[g] = s
            load[s] += size
    return keys, sums, large, home, mean


def test_sharding_against_sorting_everything(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    for shards in (4, 24):
        got = sd.shard(d, shards).toPandas()
        keys = sd.sized_keys(d).toPandas()
        keys, sums, large, home, mean = plain_shards(keys, shards)
        rows = got.merge(keys.drop(columns=["size", "text_crc32"]), on="id")
        assert len(rows) == len(got) == d.count() and set(got["shard"]) == set(range(shards))
        # slots are ranks by key, then id
        want = rows.sort_values(["shard", "key", "id"]).groupby("shard").cumcount()
        assert (rows.loc[want.index, "slot"] == want).all()
        # no group that fits is cut, and large ones lie where the plain rule puts them
        where = rows.groupby("g")["shard"].agg(["nunique", "first"])
        assert (where["nunique"] == 1).sum() >= len(where) - len([g for g in large.index if g not in home])
        assert all(where.loc[g, "first"] == s for g, s in home.items())
        # light groups come in key order, and bytes are even
        light = rows[~rows["g"].isin(large.index)].sort_values("key")
        assert light["shard"].is_monotonic_increasing
        size = got.groupby("shard")["size"].sum()
        assert size.max() / mean < 1.05 and size.min() / mean > 0.95


def test_group_of_most_of_a_shard_stays_whole(spark):
    """Five groups of equal texts, each of nine tenths of a shard, with others."""
    rows = [(k, f"same text {k % 5} " * 20) for k in range(900)] + [(2000 + k, f"text {k:04d} " * 22) for k in range(1095)]
    got = sd.shard(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), 10).toPandas()
    size = got.groupby("shard")["size"].sum()
    assert (got[got["id"] < 900].groupby("text_crc32")["shard"].nunique() == 1).all()
    assert len(size) == 10 and size.max() / size.mean() < 1.06 and size.min() / size.mean() > 0.94


def test_hot_group_is_cut(spark):
    """Equal texts with half of all bytes, some of one id or none, and distinct ones."""
    rows = [(None if k % 2 else 3, "same text " * 20) for k in range(3000)] + [(1000 + k, f"text {k} " * 25) for k in range(3000)]
    got = sd.shard(spark.createDataFrame(rows, "doc_id long, text string").repartition(7), 12, rows_per_cell=100).toPandas()
    size = got.groupby("shard")["size"].sum()
    assert len(size) == 12 and size.max() / size.mean() < 1.1 and size.min() / size.mean() > 0.9
    for _, g in got.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))


def test_keys_do_not_store_texts(spark, sf):
    """The place of a row comes from the scan itself."""
    plan = sd.sized_keys(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().toString()
    assert "documents.parquet" in plan and "/geosyn/" not in plan


def test_shard_odd_rows(odd):
    got = sd.shard(odd, 4).toPandas()
    assert len(got) == len(ODD) and got["size"].min() == 8
    assert sd.shard(odd.limit(0), 4).count() == 0


def test_write_shards(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    out = sd.write_shards(d, sd.shard(d, 4))
    assert out.count() == d.count() and out.select("shard").distinct().count() == 4


def test_splitters_are_exact(spark, sf):
    keys = stored(sd.sized_keys(spark.read.parquet(f"{sf}/documents.parquet")), "t")
    frame = keys.select("key", "size").toPandas().sort_values("key")
    probes = frame["key"].to_numpy()[[3, 50, 120]]
    assert sd._below(keys, probes).tolist() == [int(frame[frame["key"] < p]["size"].sum()) for p in probes]
    edge = frame.groupby(frame["key"] // sd.STEP)["size"].sum().cumsum()
    goals = edge.iloc[-1] * np.array([0.2, 0.5, 0.9])
    cuts = sd.splitters(keys, goals, int(edge.iloc[-1]), 1.0)
    below = np.array([frame[frame["key"] < c]["size"].sum() for c in cuts])
    best = np.array([np.abs(np.r_[0, edge] - g).min() for g in goals])
    assert np.allclose(np.abs(below - goals), best)


def test_vocabulary_file_is_the_rule():
    """Bytes have printable stand-ins in the file by the rule that the encoder repeats."""
    vocab = json.load(open(BPE, encoding="utf-8"))["model"]["vocab"]
    assert all(c in vocab for c in pk._byte_alphabet())


def test_quality_reads_the_whole_text(spark):
    """A clean opening with a junk body, the reverse, and a text of other scripts."""
    texts = ["clean words " * 40 + "#1" * 5000, "#1" * 300 + "clean words " * 4000, "é中 " * 900, "", None]
    got = [r[0] for r in spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "k int, text string").orderBy("k").select(mx.length_quality("text")).collect()]
    assert np.allclose(got, [1 + sum(c.isalpha() or c == " " for c in t or "") / max(1, len(t or "")) for t in texts])


def test_keys_of_equal_openings_differ(spark):
    """Rows of one id, or of none, with one opening."""
    rows = [(7 if k % 2 else None, "the same opening " * 8 + f"{k:04d}") for k in range(2000)]
    got = spark.createDataFrame(rows, "doc_id long, text string").select(mx.selection_key("doc_id", "text", 20)).distinct().toPandas().iloc[:, 0]
    assert len(got) == 2000 and got.max() - got.min() > 0.9
