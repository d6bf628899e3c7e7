"""Near duplicates by SimHash: exact pairs within a Hamming radius through vantage-point shards and trees.

Contract of :func:`simhash_components`
    * fingerprint: A-Z lower-cased, words between ASCII white space, shingles of ``words`` words (fewer words: the whole
      sequence; none: zero), XXH64 with seed 42 of each shingle, repeats included; a bit is set if more than half
      the hashes have it;
    * fingerprints at ``radius`` or fewer differing bits link; a component is all that links reach, named by its
      smallest id; every link within the radius is found, there is no cap on partners;
    * null and blank texts have fingerprint zero and link like others; repeated rows share a component; null ids
      stay with the component of their fingerprint but never name one unless no other id is there.

Method. Three forests of the same kind, one for each third of the bits: two fingerprints within the radius differ in ``radius // 3`` bits at most of
some third, and the Hamming distance on a third is a metric. A vantage-point tree of that metric is grown from a bounded
sample: a node has a vantage point and a cut, fingerprints at a distance up to the cut go inwards, the others outwards, and the point and the
cut are those for which the fewest fingerprints lie near the cut. Where a third cannot tell the members of a node apart, the distance on all bits is tried.
Leaves are the shards. A fingerprint lives in one leaf and is sent as a query to every other leaf that its ball reaches: a branch is pruned if the triangle
bound |d(x,v) - d(y,v)| <= d(x,y) rules it out. Of two leaves that a pair could meet in, the later one is enough. Inside a shard the tree goes on in
memory, and what is left is compared on all bits.

Scale: only distinct fingerprints take part (copies collapse in a partial aggregate). Shards follow the fingerprints in number, so they stay small; a boundary
cuts about a third of the balls, so a fingerprint has about 1.3 ** depth copies in each forest. A shard emits a spanning forest,
fewer edges than members, never all pairs. A shard above ``tile`` members is dealt into tiles and pairs of tiles. Components come from
alternating star contractions over stored tables.

:func:`similar_unique` is the pipeline's stage: texts link by the Jaccard similarity of their shingle sets, see :func:`similar_components`.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from geosyn.llm.by_value import sent
from geosyn.storage import ROW_KEY, drop_stored, stored, with_row_key

LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def fingerprint(text: str | None, words: int = 4, seed: int = 42) -> int:
    """SimHash of one whole text. Words are the ASCII-space separated runs that bytes.split() knows."""
    import xxhash

    found = (text or "").encode().translate(LOWER).split()
    if not found:
        return 0
    n = max(1, len(found) - words + 1)
    joined = b" ".join(found)
    ends = np.cumsum([len(w) + 1 for w in found]).tolist()
    starts = [0, *ends]
    h64, last = xxhash.xxh64_intdigest, len(found) - 1
    hashes = np.array([h64(joined[starts[i] : ends[min(i + words - 1, last)] - 1], seed) for i in range(n)], dtype=np.uint64)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 65536):
        ones += np.unpackbits(hashes[at : at + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > n, bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4) -> DataFrame:
    """id, fp (the 64 bits as a long)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = np.array([fingerprint(t.as_py(), words) for t in b.column(1)], dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got)], names=["id", "fp"])

    src = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    return src.mapInArrow(run, T.StructType([src.schema["id"], T.StructField("fp", T.LongType())]))


def bits_apart(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count((a ^ b).view(np.uint64))  # of a signed number it would count the absolute value's bits


def _links_in(fps: np.ndarray, other: np.ndarray | None, radius: int, leaf: int = 96, mask: int = -1, near: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs within the radius inside ``fps``, or between it and ``other``, that differ in ``near`` bits at most of the mask.

    A vantage-point tree of the mask's metric: members are split at the median distance to a vantage point; a query set goes down
    only into the halves that its distance plus or minus ``near`` still reaches.
    """
    near = radius if near is None else near
    left, right = [], []
    target = fps if other is None else other
    part = np.int64(mask)

    def close(a: np.ndarray, b: np.ndarray) -> None:
        for at in range(0, len(a), 2048):
            hit = bits_apart(fps[a[at : at + 2048], None], target[None, b]) <= radius
            i, j = np.nonzero(hit)
            left.append(a[at + i])
            right.append(b[j])

    stack = [(np.arange(len(fps)), np.arange(len(target)))]
    while stack:
        q, t = stack.pop()
        if not len(q) or not len(t):
            continue
        if len(t) <= leaf or len(q) * len(t) <= leaf * leaf:
            close(q, t)
            continue
        v = target[t[len(t) // 2]]
        d = bits_apart(target[t] & part, v & part).astype(np.int16)
        mid = np.median(d)
        inner = d <= mid
        if inner.all():
            inner = d < mid
        if inner.all() or not inner.any():
            close(q, t)
            continue
        reach = bits_apart(fps[q] & part, v & part).astype(np.int16)
        stack.append((q[reach <= d[inner].max() + near], t[inner]))
        stack.append((q[reach >= d[~inner].min() - near], t[~inner]))
    return (np.concatenate(left), np.concatenate(right)) if left else (np.zeros(0, int), np.zeros(0, int))


def spanning(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Root (smallest index) of each of n nodes under the edges a-b, by pointer jumping."""
    root = np.arange(n)
    while True:
        ra, rb = root[a], root[b]
        off = ra != rb
        if not off.any():
            return root
        np.minimum.at(root, np.maximum(ra[off], rb[off]), np.minimum(ra[off], rb[off]))
        while (root[root] != root).any():
            root = root[root]


def thirds(bands: int = 3) -> list[int]:
    """Masks of equal parts of the 64 bits, signed."""
    edge = [round(64 * k / bands) for k in range(bands + 1)]
    return [_signed(((1 << edge[k + 1]) - 1) ^ ((1 << edge[k]) - 1)) for k in range(bands)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


@dataclass
class VantageTree:
    """Nodes as arrays; a node with ``leaf`` >= 0 is a shard. Leaves are numbered from the innermost outwards."""

    point: np.ndarray
    mask: np.ndarray
    reach: np.ndarray
    cut: np.ndarray
    inner: np.ndarray
    outer: np.ndarray
    leaf: np.ndarray

    def route(self, fps: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
        """Positions, leaves, whether the leaf is the fingerprint's own, and how many branches the bound has pruned.

        A query goes only to leaves numbered above its own: of two fingerprints, one is a query in the other's leaf.
        """
        at, node, own = np.arange(len(fps)), np.zeros(len(fps), np.int64), np.ones(len(fps), bool)
        out_at, out_leaf, out_own, pruned = [], [], [], 0
        while len(at):
            done = self.leaf[node] >= 0
            out_at.append(at[done])
            out_leaf.append(self.leaf[node[done]])
            out_own.append(own[done])
            at, node, own = at[~done], node[~done], own[~done]
            d = bits_apart(fps[at] & self.mask[node], self.point[node] & self.mask[node]).astype(np.int64)
            inside = d <= self.cut[node]
            into, out = d - self.reach[node] <= self.cut[node], d + self.reach[node] > self.cut[node]
            pruned += int((~into).sum() + (~out).sum())
            # a query that left its own path at the outer side would go to earlier leaves
            first = into & ~(own & ~inside)
            at, node, own = np.concatenate([at[first], at[out]]), np.concatenate([self.inner[node[first]], self.outer[node[out]]]), np.concatenate([own[first], own[out] & ~inside[out]])
        return np.concatenate(out_at), np.concatenate(out_leaf), np.concatenate(out_own), pruned


def grow_tree(sample: np.ndarray, mask: int, near: int, radius: int, leaf: int, seed: int = 1, tries: int = 6) -> VantageTree:
    """A vantage-point tree of the mask's metric, in which linked fingerprints are at ``near`` or less, with ``leaf`` of the sample at most in a leaf that can be split."""
    rng = np.random.default_rng(seed)
    rows: list[list[int]] = []
    leaves = 0
    # depth first with the inner side on top, so leaves are numbered in the order of routing
    stack = [(np.arange(len(sample)), -1, 0)]
    while stack:
        members, parent, side = stack.pop()
        me = len(rows)
        if parent >= 0:
            rows[parent][4 + side] = me
        best = None
        if len(members) > leaf:
            for part, reach in ((mask, near), (-1, radius)):
                for v in sample[rng.choice(members, min(tries, len(members)), replace=False)]:
                    d = bits_apart(sample[members] & np.int64(part), v & np.int64(part))
                    up_to = np.cumsum(np.bincount(d, minlength=65 + 2 * reach)) / len(members)
                    cuts = np.arange(64)
                    inside = up_to[cuts]
                    crossed = up_to[cuts + reach] - np.where(cuts >= reach, up_to[np.maximum(cuts - reach, 0)], 0.0)
                    with np.errstate(divide="ignore", invalid="ignore"):
                        told = -(inside * np.log2(inside) + (1 - inside) * np.log2(1 - inside))
                        cost = np.where((inside >= 0.05) & (inside <= 0.95), np.log2(1 + crossed) / told, np.inf)
                    k = int(cost.argmin())
                    if cost[k] < 0.9 and (best is None or cost[k] < best[0]):
                        best = (cost[k], int(v), part, reach, k, d <= k)
                if best is not None:
                    break
        if best is None:
            rows.append([0, 0, 0, 0, -1, -1, leaves])
            leaves += 1
            continue
        _, v, part, reach, k, inner = best
        rows.append([v, part, reach, k, -1, -1, -1])
        stack += [(members[~inner], me, 1), (members[inner], me, 0)]
    cols = np.array(rows, dtype=np.int64).T
    return VantageTree(*(np.ascontiguousarray(c) for c in cols))


def shards(fps: DataFrame, n: int, radius: int = 4, leaf_rows: int = 2048, max_sample: int = 1 << 18, bands: int = 3) -> tuple[DataFrame, list[int], int]:
    """keyed(fp, band, leaf, home), the bands' masks and their radius. fps(fp): distinct, stored; n: how many."""
    masks, near = thirds(bands), radius // bands
    drawn = fps.filter(F.pmod(F.xxhash64("fp"), F.lit(max(n, 1))) < max_sample)
    sample = np.sort(np.array([r[0] for r in drawn.select("fp").collect()], dtype=np.int64))  # about max_sample numbers at most
    # eight leaves at least where there are members for them, so that the tree decides at every size
    leaf = max(8, min(math.ceil(leaf_rows * len(sample) / max(n, 1)), len(sample) // 8))
    trees = sent(fps.sparkSession, [grow_tree(sample, m, near, radius, leaf, k) for k, m in enumerate(masks)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grown = trees()
        for b in batches:
            fp = b.column(0).to_numpy()
            for k, tree in enumerate(grown):
                at, leaf, own, _ = tree.route(fp)
                yield pa.RecordBatch.from_arrays([pa.array(fp[at]), pa.array(np.full(len(at), k, np.int32)), pa.array(leaf), pa.array(own)], names=["fp", "band", "leaf", "home"])

    return fps.select("fp").mapInArrow(run, "fp long, band int, leaf long, home boolean"), masks, near


def links(fps: DataFrame, n: int, radius: int = 4, tile: int = 8192, leaf_rows: int = 2048) -> DataFrame:
    """Edges src > dst whose components are those of all pairs within the radius. fps(fp): distinct, stored; n: how many."""
    keyed, masks, near = shards(fps, n, radius, leaf_rows)
    return _shard_links(stored(keyed, "simhash-shards"), radius, tile, masks, near)


def _shard_links(keyed: DataFrame, radius: int, tile: int, masks: list[int] | None = None, near: int | None = None) -> DataFrame:
    """The same for any keyed(fp, band, leaf, home): pairs within the radius that share a shard, one of them at home there.

    ``masks`` of the bands and their radius ``near`` prune inside a shard; without them all bits do.
    """
    large = keyed.groupBy("band", "leaf").agg(F.count(F.lit(1)).alias("members")).filter(F.col("members") > tile)
    large = stored(large.select(F.col("band").alias("l_band"), F.col("leaf").alias("l_leaf"), F.ceil(F.col("members") / tile).cast("int").alias("tiles")), "simhash-large")
    # a large shard: tile t meets every tile u once, in the group (min, max)
    if large.isEmpty():
        dealt = keyed.select("fp", "band", "leaf", "home", F.lit(0).alias("t"), F.lit(0).alias("u"), F.lit(0).alias("own"))
    else:
        wide = keyed.join(large, (F.col("band") == F.col("l_band")) & (F.col("leaf") == F.col("l_leaf")), "left")
        own = F.when(F.col("tiles").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64("fp"), F.col("tiles")).cast("int"))
        wide = wide.select("fp", "band", "leaf", "home", own.alias("own"), F.explode(F.sequence(F.lit(0), F.coalesce(F.col("tiles"), F.lit(1)) - 1)).alias("o"))
        dealt = wide.select("fp", "band", "leaf", "home", F.least("own", "o").alias("t"), F.greatest("own", "o").alias("u"), "own")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def edges(groups: list[pa.RecordBatch]) -> pa.RecordBatch:
            tab = pa.Table.from_batches(groups)
            fp = tab.column("fp").to_numpy().astype(np.int64)
            keys = np.stack([tab.column(c).to_numpy().astype(np.int64) for c in ("band", "leaf", "t", "u")])
            edge = np.flatnonzero(np.r_[True, (keys[:, 1:] != keys[:, :-1]).any(axis=0), True])
            sizes = np.diff(edge)
            out_a, out_b = [], []
            own, home = tab.column("own").to_numpy(), tab.column("home").to_numpy()
            least = 2
            if masks is None:
                # shards that no tree made are mostly of a few members: all of them at once, at shifts 1, 2, ... of the sorted rows
                least = 65
                small = np.repeat(sizes, sizes) < least
                group = np.repeat(np.arange(len(sizes)), sizes)
                for shift in range(1, min(least, int(sizes.max(initial=1)))):
                    i = np.flatnonzero(small[:-shift] & (group[:-shift] == group[shift:]))
                    if not len(i):
                        break
                    hit = bits_apart(fp[i], fp[i + shift]) <= radius
                    out_a.append(fp[i[hit]])
                    out_b.append(fp[i[hit] + shift])
            for g in np.flatnonzero(sizes >= least):
                here = slice(edge[g], edge[g + 1])
                x, at_home = fp[here], home[here]
                metric = {} if masks is None else {"mask": masks[keys[0, edge[g]]], "near": near}
                t, u = keys[2, edge[g]], keys[3, edge[g]]
                if t == u:
                    mine, guests = np.flatnonzero(at_home), np.flatnonzero(~at_home)
                    a, b = _links_in(x[mine], None, radius, **metric)
                    c, d = _links_in(x[guests], x[mine], radius, **metric)
                    root = spanning(len(x), np.r_[mine[a], guests[c]], np.r_[mine[b], mine[d]])
                else:
                    mine = own[here] == t
                    x = np.concatenate([x[mine], x[~mine]])
                    k = int(mine.sum())
                    a, b = _links_in(x[:k], x[k:], radius, **metric)
                    root = spanning(len(x), a, b + k)
                far = root != np.arange(len(x))
                out_a.append(x[far])
                out_b.append(x[root[far]])
            a = np.concatenate(out_a) if out_a else np.zeros(0, np.int64)
            b = np.concatenate(out_b) if out_b else np.zeros(0, np.int64)
            pairs = np.unique(np.stack([np.maximum(a, b), np.minimum(a, b)]), axis=1) if len(a) else np.zeros((2, 0), np.int64)
            return pa.RecordBatch.from_arrays([pa.array(pairs[0]), pa.array(pairs[1])], names=["src", "dst"])

        rows = 0
        for b in batches:
            if b.num_rows == 0:
                continue
            # cut at the last change of shard, so that a shard is never seen in two halves
            key = np.stack([b.column(c).to_numpy() for c in ("band", "leaf", "t", "u")])
            change = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0))
            if held and rows > 20_000:
                last = held[-1]
                same = all(last.column(c)[last.num_rows - 1] == b.column(c)[0] for c in ("band", "leaf", "t", "u"))
                if not same:
                    yield edges(held)
                    held, rows = [], 0
                elif len(change):
                    yield edges([*held, b.slice(0, int(change[0]) + 1)])
                    b = b.slice(int(change[0]) + 1)
                    held, rows = [], 0
            held.append(b)
            rows += b.num_rows
        if held:
            yield edges(held)

    sorted_ = dealt.repartition("band", "leaf", "t", "u").sortWithinPartitions("band", "leaf", "t", "u")
    return sorted_.mapInArrow(run, "src long, dst long")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """node, root (smallest node of its component) by alternating large-star and small-star contraction.

    Every round is two shuffles over the edges, cut by a stored table; a node's neighbours meet in aggregates
    and joins only, so a hub is never gathered in one task.
    """
    now = stored(edges.filter("src <> dst").distinct(), "components")
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        least = both.groupBy("src").agg(F.least(F.min("dst"), F.col("src")).alias("m")).select(F.col("src").alias("n"), "m")
        least = stored(least, "components-least")  # a plain scan: adaptive execution can split a hub in the join
        # large star: neighbours above the node go to the smallest of the neighbourhood
        large = both.filter("dst > src").join(least, F.col("src") == F.col("n")).select(F.col("dst").alias("src"), F.col("m").alias("dst"))
        large = stored(large.filter("src <> dst").distinct(), "components-large")
        # small star: a node and its smaller neighbours go to the smallest of them
        small_min = large.groupBy("src").agg(F.min("dst").alias("m")).select(F.col("src").alias("n"), "m")
        small = large.join(small_min, F.col("src") == F.col("n")).select("src", "dst", "m")
        new = small.select(F.col("dst").alias("src"), F.col("m").alias("dst")).unionByName(small.select("src", F.col("m").alias("dst")))
        new = stored(new.filter("src <> dst").distinct(), "components")
        stars = new.groupBy("src").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").isEmpty()
        hubs = new.select(F.col("dst").alias("src")).distinct().join(new.select("src").distinct(), "src", "left_semi").isEmpty()
        drop_stored(new.sparkSession, now, large, least)
        now = new
        if stars and hubs:
            return now.select(F.col("src").alias("node"), F.col("dst").alias("root"))
    raise RuntimeError(f"components not contracted after {max_rounds} rounds")


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4, radius: int = 4, tile: int = 8192) -> DataFrame:
    """id, fp, component (smallest id that links reach) for every row."""
    rows = stored(fingerprints(docs, id_col, text_col, words), "simhash-rows")
    groups = stored(rows.groupBy("fp").agg(F.min("id").alias("first")), "simhash-fps")
    roots = components(links(groups.select("fp"), groups.count(), radius, tile))
    named = groups.join(roots, groups["fp"] == roots["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    least = named.groupBy("root").agg(F.min("first").alias("component")).withColumnRenamed("root", "r")
    # only fingerprints whose name differs from their own smallest id need a lookup
    moved = stored(named.join(least, named["root"] == F.col("r")).select(F.col("fp").alias("m_fp"), "component"), "simhash-named")
    return rows.join(moved, rows["fp"] == F.col("m_fp")).select("id", "fp", "component")


def _one_of_each(keyed: DataFrame, found: DataFrame, id_col: str, own: list[str]) -> DataFrame:
    """Rows of ``keyed`` that stay: of each component of found(key, component) with several rows that with the smallest id (null last), then the first row."""
    found = stored(found, "near-found")
    pairs = found.groupBy("component").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select(F.col("component").alias("c"))
    group = stored(found.join(pairs, found["component"] == F.col("c")).select(F.col("key").alias("k"), "c"), "near-group")
    ids = stored(keyed.select(F.col(ROW_KEY), F.col(id_col).alias("id")).join(group, F.col(ROW_KEY) == F.col("k")).select("k", "c", "id"), "near-ids")
    best = ids.groupBy("c").agg(F.min(F.struct(F.col("id").isNull().alias("n"), F.col("id").alias("i"), F.col("k").alias("k")))["k"].alias("stays"))
    drop = stored(ids.join(best.withColumnRenamed("c", "b_c"), ids["c"] == F.col("b_c")).filter("k <> stays").select(F.col("k").alias("__drop")), "near-drop")
    return keyed.join(drop, F.col(ROW_KEY) == F.col("__drop"), "left_anti").select(*own)


def near_unique(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, radius: int = 4) -> DataFrame:
    """The rows of ``docs`` that stay: one of each group that links within the radius reach. Ids may be null or repeat."""
    keyed, own = with_row_key(docs)
    found = simhash_components(keyed, ROW_KEY, text_col, words, radius)
    return _one_of_each(keyed, found.select(F.col("id").alias("key"), "component"), id_col, own)


def similar_radius(similarity: float, spread: float = 5.0) -> int:
    """Differing bits of two sets of this Jaccard similarity: the mean by the angle between them and ``spread`` standard deviations more."""
    p = math.acos(2 * similarity / (1 + similarity)) / math.pi
    return min(64, math.ceil(64 * p + spread * math.sqrt(64 * p * (1 - p))))


def shingle_set(text: str | None, words: int = 5, seed: int = 42) -> np.ndarray:
    """Hashes of the distinct shingles of one whole text, sorted; none for a text without words."""
    import xxhash

    found = (text or "").encode().translate(LOWER).split()
    if not found:
        return np.zeros(0, np.uint64)
    joined, n = b" ".join(found), max(1, len(found) - words + 1)
    starts = [0, *np.cumsum([len(w) + 1 for w in found]).tolist()]
    h64, last = xxhash.xxh64_intdigest, len(found) - 1
    return np.unique(np.array([h64(joined[starts[i] : starts[min(i + words - 1, last) + 1] - 1], seed) for i in range(n)], dtype=np.uint64))


def set_fingerprint(hashes: np.ndarray) -> int:
    """SimHash of a set: each shingle counts once, so that the distance follows the similarity of sets."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 65536):
        ones += np.unpackbits(hashes[at : at + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view(np.int64)[0])


def set_shards(hashes: np.ndarray, shards: int, together: int) -> list[int]:
    """``shards`` keys, each of the smallest elements under ``together`` orders: two sets agree on one with the chance similarity ** together."""
    if not len(hashes):
        return [0] * shards
    rng = np.random.default_rng(7)
    odd = rng.integers(0, 1 << 62, shards * together, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    least = np.empty(len(odd), np.uint64)
    for k, a in enumerate(odd):
        mixed = (hashes ^ (hashes >> np.uint64(29))) * a
        least[k] = (mixed ^ (mixed >> np.uint64(32))).min()
    fold = np.zeros(shards, np.uint64)
    for k in range(together):
        fold = (fold ^ least[k::together]) * np.uint64(0x9E3779B97F4A7C15)
        fold ^= fold >> np.uint64(31)
    return fold.view(np.int64).tolist()


def _verified(sets: list[np.ndarray], fps: np.ndarray, similarity: float, radius: int, own: np.ndarray | None) -> np.ndarray:
    """Root of each member under the pairs of this similarity; with ``own``, of pairs across its two sides only.

    Members that already share a root are not compared again, so a group of near copies costs about one pass.
    """
    n = len(sets)
    size = np.array([len(s) for s in sets])
    root = np.arange(n)
    for i in range(n - 1):
        j = np.arange(i + 1, n)
        j = j[root[j] != root[i]]
        if own is not None:
            j = j[own[j] != own[i]]
        j = j[(np.minimum(size[j], size[i]) >= similarity * np.maximum(size[j], size[i])) & (bits_apart(fps[j], fps[i]) <= radius)]
        j = j[size[j] > 0] if size[i] else j[size[j] == 0]
        if not len(j):
            continue
        if size[i]:
            flat = np.concatenate([sets[x] for x in j])
            at = np.searchsorted(sets[i], flat)
            hit = sets[i][np.minimum(at, size[i] - 1)] == flat
            common = np.add.reduceat(hit.astype(np.int64), np.r_[0, np.cumsum(size[j])[:-1]])
            j = j[common >= similarity * (size[i] + size[j] - common) - 1e-9]
        for r in np.unique(root[j]):
            lo, hi = min(root[i], r), max(root[i], r)
            root[root == hi] = lo
    return root


def similar_components(docs: DataFrame, key: str, text_col: str = "text", words: int = 5, similarity: float = 0.8, shards: int = 24, together: int = 3, tile: int = 1024) -> DataFrame:
    """key, component (a key of the group) for rows with a partner: texts whose shingle sets have this Jaccard similarity link, each link verified on the whole sets.

    ``key`` is a column that tells rows apart. Candidates lie within the SimHash radius of the similarity. At that radius the pigeonhole
    bands would hold three bits and prune nothing, so shards are keyed by ``together`` smallest elements instead: a pair at 0.8 misses all of
    24 shards with the chance (1 - 0.8 ** 3) ** 24, below 1e-7. What candidates reach is a group; its sets meet once, in tiles, and are compared exactly.
    """
    radius = similar_radius(similarity)
    src = docs.select(F.col(key).alias("key"), F.col(text_col).cast("string").alias("text"))

    def narrow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for b in batches:
            fps, digests, keys = [], [], []
            for t in b.column(1):
                s = shingle_set(t.as_py(), words)
                fps.append(set_fingerprint(s))
                digests.append(xxhash.xxh128_digest(s.tobytes()))
                keys.append(set_shards(s, shards, together))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps, pa.int64()), pa.array(digests, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], names=["key", "fp", "digest", "leaves"])

    schema = T.StructType([src.schema["key"], T.StructField("fp", T.LongType()), T.StructField("digest", T.BinaryType()), T.StructField("leaves", T.ArrayType(T.LongType()))])
    rows = stored(src.mapInArrow(narrow, schema), "similar-rows")
    # equal sets are one member
    members = stored(rows.groupBy("fp", "digest").agg(F.min("key").alias("first"), F.first("leaves").alias("leaves")), "similar-members")
    keyed = members.select("fp", F.posexplode("leaves").alias("band", "leaf"), F.lit(True).alias("home")).distinct()
    many = keyed.groupBy("band", "leaf").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select("band", "leaf")
    keyed = stored(keyed.join(stored(many, "similar-shards"), ["band", "leaf"], "left_semi"), "similar-keyed")
    near = components(_shard_links(keyed, radius, 2048))
    reached = stored(near.select(F.col("node").alias("g_fp"), "root").unionByName(near.select(F.col("root").alias("g_fp"), "root").distinct()), "similar-reached")
    same = members.groupBy("fp").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select(F.col("fp").alias("s_fp"))
    joined = members.join(reached, members["fp"] == F.col("g_fp"), "left").join(same, members["fp"] == F.col("s_fp"), "left")
    grouped = stored(joined.filter("root IS NOT NULL OR s_fp IS NOT NULL").select(F.col("first").alias("m_key"), F.coalesce("root", "fp").alias("g"), "fp"), "similar-groups")
    large = stored(grouped.groupBy("g").agg(F.ceil(F.count(F.lit(1)) / tile).cast("int").alias("tiles")).filter("tiles > 1").withColumnRenamed("g", "l_g"), "similar-large")

    def whole_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [shingle_set(t.as_py(), words).view(np.int64) for t in b.column(3)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(got, pa.list_(pa.int64()))], names=["m_key", "g", "fp", "s"])

    texts = src.join(grouped, src["key"] == F.col("m_key")).select("m_key", "g", "fp", "text")
    k_type = src.schema["key"].dataType
    sets = texts.mapInArrow(whole_sets, T.StructType([T.StructField("m_key", k_type), T.StructField("g", T.LongType()), T.StructField("fp", T.LongType()), T.StructField("s", T.ArrayType(T.LongType()))]))
    wide = stored(sets, "similar-sets").join(large, F.col("g") == F.col("l_g"), "left")
    own = F.when(F.col("tiles").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64("m_key"), F.col("tiles")).cast("int"))
    wide = wide.select("m_key", "g", "fp", "s", own.alias("own"), F.explode(F.sequence(F.lit(0), F.coalesce(F.col("tiles"), F.lit(1)) - 1)).alias("o"))
    dealt = wide.select("m_key", "g", "fp", "s", "own", F.least("own", "o").alias("t"), F.greatest("own", "o").alias("u"))

    def verify(tab: pa.Table) -> pa.Table:
        tab = tab.combine_chunks()
        keys, fps, side = tab.column("m_key"), tab.column("fp").to_numpy().astype(np.int64), tab.column("own").to_numpy()
        sets = [np.asarray(s.values.to_numpy(zero_copy_only=False)).view(np.uint64) for s in tab.column("s")]
        across = tab.column("t")[0].as_py() != tab.column("u")[0].as_py() if len(tab) else False
        root = _verified(sets, fps, similarity, radius, side if across else None)
        moved = np.flatnonzero(root != np.arange(len(root)))
        return pa.Table.from_arrays([keys.take(pa.array(moved)), keys.take(pa.array(root[moved]))], names=["a", "b"])

    edges = dealt.groupBy("g", "t", "u").applyInArrow(verify, T.StructType([T.StructField("a", k_type), T.StructField("b", k_type)]))
    edges = edges.select(F.greatest("a", "b").alias("src"), F.least("a", "b").alias("dst"))
    roots = components(edges)
    roots = stored(roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct()), "similar-roots")
    first = members.join(roots, members["first"] == F.col("node"), "left").select("fp", "digest", F.coalesce("root", "first").alias("component"))
    first = stored(first.withColumnRenamed("fp", "f_fp").withColumnRenamed("digest", "f_digest"), "similar-first")
    return rows.join(first, (rows["fp"] == F.col("f_fp")) & (rows["digest"] == F.col("f_digest"))).select("key", "component")


def similar_unique(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of ``docs`` that stay: one of each group that links of this similarity reach, that with the smallest id (null last), then the first row."""
    keyed, own = with_row_key(docs)
    return _one_of_each(keyed, similar_components(keyed, ROW_KEY, text_col, words, similarity), id_col, own)


def hex16(fp: str = "fp"):
    return F.lpad(F.lower(F.hex(F.col(fp))), 16, "0")


def brute_components(frame: pd.DataFrame, radius: int = 4) -> pd.Series:
    """All pairs, for tests: the smallest id of each row's component; frame(id, fp)."""
    fp = frame["fp"].to_numpy().astype(np.int64)
    a, b = np.nonzero(bits_apart(fp[:, None], fp[None, :]) <= radius)
    root = spanning(len(fp), a, b)
    return frame["id"].groupby(root).transform("min")
