"""Nearest neighbours by learned partitions: a balanced cut of a neighbour graph, and a small classifier that routes.

Contract of :func:`search`
    * nearness is the inner product in double precision, on the vectors as given; every candidate but the query's own row is ranked, ties
      go to the smaller id; a query gets ``k`` neighbours, or all candidates where there are fewer;
    * vectors that are null, empty, all zero or hold null or non-finite components take no part, and rows with a null id neither;
    * vectors of different lengths have no inner product: each length is searched on its own (the most frequent one by learned
      parts, the others whole); products beyond the range of doubles rank as infinite, those without a value take no part;
    * repeated ids are rows of their own: each such query has its own list, in which the other rows of its id are candidates;
    * an empty table gives an empty result; other columns are ignored.

Method. On a bounded sample (``max_sample`` vectors with the smallest hash of their row) the graph of nearest neighbours is cut into balanced parts by
capacity-bound moves of vertices to the part that holds most of their neighbours. A small network learns the parts of a vector's neighbours from the
vector. Every row of the table is put into its likeliest part; a query goes to its likeliest parts until they hold ``mass`` of the probability and
more than ``k`` rows, and is ranked there with exact products. The expected recall is about ``mass``; tests measure it against brute force.

Scale: the number of parts follows the rows up to ``max_sample`` / 32, and a part is dealt into blocks of ``block`` rows, so neither a part nor a
frequent vector grows a task. Queries go to the blocks of their parts; a block's rows move once, and again only for each ``queries_per_pack``
queries that its part has. What a query probes depends on how well the data part, not on the size: on vectors without clusters the share for a given recall is large.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosyn.llm.by_value import sent
from geosyn.storage import stored


@dataclass
class Router:
    mean: np.ndarray
    scale: float
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: np.ndarray

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        h = np.maximum(0, ((x - self.mean) * self.scale) @ self.w1 + self.b1)
        z = h @ self.w2 + self.b2
        z = np.exp(z - z.max(axis=1, keepdims=True))
        return z / z.sum(axis=1, keepdims=True)


def neighbour_graph(x: np.ndarray, k: int) -> np.ndarray:
    """Indices of the k nearest by inner product of each row, itself left out."""
    k = min(k, len(x) - 1)
    out = np.empty((len(x), k), np.int64)
    for a in range(0, len(x), 1024):
        s = x[a : a + 1024] @ x.T
        s[np.arange(len(s)), np.arange(a, a + len(s))] = -np.inf
        out[a : a + 1024] = np.argpartition(-s, k - 1, axis=1)[:, :k]
    return out


def balanced_parts(graph: np.ndarray, x: np.ndarray, parts: int, slack: float = 0.1, rounds: int = 30, seed: int = 1) -> np.ndarray:
    """Part of each vertex. Starts from median cuts along directions of spread, then moves vertices towards their neighbours."""
    n = len(x)
    part = np.zeros(n, np.int64)
    rng = np.random.default_rng(seed)
    stack = [(np.arange(n), 0, parts)]
    while stack:
        rows, first, count = stack.pop()
        if count == 1:
            part[rows] = first
            continue
        y = x[rows] - x[rows].mean(axis=0)
        v = rng.normal(size=x.shape[1])
        for _ in range(8):  # power steps: the direction of most spread
            v = y.T @ (y @ v)
            v /= np.linalg.norm(v) + 1e-12
        order = rows[np.argsort(y @ v, kind="stable")]
        left = count // 2
        cut = len(rows) * left // count
        stack += [(order[:cut], first, left), (order[cut:], first + left, count - left)]
    capacity = int(np.ceil(n / parts * (1 + slack)))
    src = np.repeat(np.arange(n), graph.shape[1])
    dst = graph.reshape(-1)
    for _ in range(rounds):
        near = np.zeros((n, parts), np.int32)
        np.add.at(near, (src, part[dst]), 1)
        np.add.at(near, (dst, part[src]), 1)
        want = near.argmax(axis=1)
        gain = near[np.arange(n), want] - near[np.arange(n), part]
        sizes = np.bincount(part, minlength=parts)
        moved = 0
        for i in np.argsort(-gain, kind="stable"):
            if gain[i] <= 0:
                break
            if sizes[want[i]] < capacity and rng.random() < 0.7:
                sizes[part[i]] -= 1
                sizes[want[i]] += 1
                part[i] = want[i]
                moved += 1
        if moved < n // 500:
            break
    return part


def learn_router(x: np.ndarray, parts: int, neighbours: int = 12, hidden: int = 96, epochs: int = 24, seed: int = 2) -> Router:
    graph = neighbour_graph(x, neighbours)
    part = balanced_parts(graph, x, parts)
    target = np.zeros((len(x), parts))
    np.add.at(target, (np.repeat(np.arange(len(x)), graph.shape[1]), part[graph.reshape(-1)]), 1.0)
    target[np.arange(len(x)), part] += 2.0
    target /= target.sum(axis=1, keepdims=True)
    rng = np.random.default_rng(seed)
    mean, scale = x.mean(axis=0), 1.0 / (x.std() + 1e-12)
    net = [rng.normal(size=(x.shape[1], hidden)) * np.sqrt(2 / x.shape[1]), np.zeros(hidden), rng.normal(size=(hidden, parts)) * np.sqrt(1 / hidden), np.zeros(parts)]
    m, v, step = [np.zeros_like(p) for p in net], [np.zeros_like(p) for p in net], 0
    z = (x - mean) * scale
    for _ in range(epochs):
        order = rng.permutation(len(x))
        for a in range(0, len(x), 256):
            rows = order[a : a + 256]
            h = np.maximum(0, z[rows] @ net[0] + net[1])
            o = h @ net[2] + net[3]
            o = np.exp(o - o.max(axis=1, keepdims=True))
            d = (o / o.sum(axis=1, keepdims=True) - target[rows]) / len(rows)
            dh = (d @ net[2].T) * (h > 0)
            grads = [z[rows].T @ dh, dh.sum(axis=0), h.T @ d, d.sum(axis=0)]
            step += 1
            for i, g in enumerate(grads):
                m[i] = 0.9 * m[i] + 0.1 * g
                v[i] = 0.999 * v[i] + 0.001 * g * g
                net[i] -= 3e-3 * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
    return Router(mean, scale, *net)


def clean_vectors(table: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """row (a number of its own), vec_id, v (doubles): the rows that take part."""
    v = F.transform(F.col(vec_col), lambda e: e.cast("double"))
    rows = table.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).filter("vec_id IS NOT NULL AND v IS NOT NULL AND size(v) > 0")
    fine = F.forall("v", lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) != float("inf"))) & F.exists("v", lambda e: e != 0)
    return rows.filter(fine).select(F.monotonically_increasing_id().alias("row"), "vec_id", "v")


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 1))


def top_k(q: np.ndarray, q_rows: np.ndarray, x: np.ndarray, x_rows: np.ndarray, x_ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Query positions, candidate positions and exact scores of each query's k best, ties to smaller ids, its own row left out."""
    with np.errstate(over="ignore", invalid="ignore"):
        rough = q @ x.T
        at = np.argsort(x_rows)
        own = at[np.minimum(np.searchsorted(x_rows[at], q_rows), len(at) - 1)]
        mine = np.flatnonzero(x_rows[own] == q_rows)
        rough[mine, own[mine]] = np.nan
        rank = np.where(np.isnan(rough), -np.inf, rough)
        kk = min(k + 1, rank.shape[1])
        kth = -np.partition(-rank, kk - 1, axis=1)[:, kk - 1]
        # the product of matrices sums in another order than the exact score
        slack = 4e-16 * x.shape[1] * np.linalg.norm(q, axis=1) * np.linalg.norm(x, axis=1).max(initial=0.0)
        qi, xi = np.nonzero((rank >= (kth - np.where(np.isfinite(kth), slack, 0.0))[:, None]) & ~np.isnan(rough))
        # one summing order for every pair, so equal vectors have equal scores wherever they lie
        exact = np.empty(len(qi))
        for a in range(0, len(qi), 65536):
            exact[a : a + 65536] = (q[qi[a : a + 65536]] * x[xi[a : a + 65536]]).sum(axis=1)
    order = np.lexsort((x_ids[xi], -exact, qi))
    qi, xi, exact = qi[order], xi[order], exact[order]
    keep = np.arange(len(qi)) - np.searchsorted(qi, qi, side="left") < k
    return qi[keep], xi[keep], exact[keep]


def probes(p: np.ndarray, sizes: np.ndarray, mass: float, k: int) -> np.ndarray:
    """Which parts (queries x parts) hold ``mass`` of the probability and more than ``k`` rows, likeliest first."""
    order = np.argsort(-p, axis=1, kind="stable")
    before = lambda v: np.cumsum(v, axis=1) - v
    take = (before(np.take_along_axis(p, order, 1)) < mass) | (before(sizes[order]) <= k)
    out = np.zeros(p.shape, bool)
    np.put_along_axis(out, order, take, 1)
    return out


def part_count(n: int, sample: int, rows_per_part: int) -> int:
    """Eight parts at least, one for ``rows_per_part`` rows, as far as each has some of the sample."""
    return max(1, min(max(8, n // rows_per_part), max(8, sample // 32), sample // 8))


def search(table: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", every: int = 20, k: int = 20, rows_per_part: int = 512, max_sample: int = 8192, mass: float = 0.95, block: int = 16384, queries_per_pack: int = 8192) -> DataFrame:
    """query_id, rank, vec_id, score for the rows whose id ``every`` divides, against all rows."""
    spark = table.sparkSession
    rows = stored(clean_vectors(table, id_col, vec_col), "ann-rows")
    lengths = [tuple(r) for r in rows.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").collect()]  # one row a length
    if not lengths:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    (dim, n), others = lengths[0], [d for d, _ in lengths[1:]]
    drawn = rows.filter(F.size("v") == dim).select("v", "row", F.xxhash64("row", F.lit(1)).alias("h")).orderBy("h", "row").limit(max_sample)
    sample = np.array([r[0] for r in drawn.select("v").collect()])  # bounded by max_sample
    sample = _unit(sample)
    parts = part_count(n, len(sample), rows_per_part)
    # weights of fixed size: hidden units x (dimensions + parts)
    router = sent(spark, (learn_router(sample, parts) if parts > 1 else None, dim, parts, others))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net, dim, parts, others = router()
        for b in batches:
            size = np.diff(b.column(2).offsets.to_numpy())
            part = np.array([parts + others.index(s) if s != dim else 0 for s in size.tolist()], np.int32)
            main = np.flatnonzero(size == dim)
            if net is not None and len(main):
                part[main] = net.probabilities(_unit(_matrix(b.column(2).take(pa.array(main))))).argmax(axis=1)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(part)], names=["row", "vec_id", "v", "part"])

    placed = stored(rows.mapInArrow(place, "row long, vec_id long, v array<double>, part int"), "ann-placed")
    is_query = F.pmod("vec_id", F.lit(every)) == 0
    held = {r[0]: r[1] for r in placed.groupBy("part").count().collect()}  # one row a part
    sizes = np.array([held.get(p, 0) for p in range(parts + len(others))])
    blocks = np.maximum(1, -(-sizes // block))
    routing = sent(spark, (sizes, mass, k))

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net, dim, parts, _ = router()
        sizes, mass, k = routing()
        for b in batches:
            home = b.column(3).to_numpy()
            to = np.zeros((b.num_rows, len(sizes)), bool)
            to[np.arange(len(home)), home] = True
            main = np.flatnonzero(home < parts)
            if net is not None and len(main):
                to[main, :parts] = probes(net.probabilities(_unit(_matrix(b.column(2).take(pa.array(main))))), sizes[:parts], mass, k)
            qi, part = np.nonzero(to & (sizes > 0))
            at = pa.array(qi)
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), b.column(2).take(at), pa.array(part.astype(np.int32))], names=["row", "vec_id", "v", "part"])

    queries = placed.filter(is_query)
    sent_to = stored(queries.mapInArrow(route, "row long, vec_id long, v array<double>, part int"), "ann-queries")
    asked = {r[0]: r[1] for r in sent_to.groupBy("part").count().collect()}  # one row a part
    packs = np.maximum(1, -(-np.array([asked.get(p, 0) for p in range(len(sizes))]) // queries_per_pack))
    of = lambda v: F.element_at(F.array(*[F.lit(int(c)) for c in v]), F.col("part") + 1)
    deal = lambda seed, v: F.pmod(F.xxhash64("row", F.lit(seed)), of(v)).cast("int")
    every_one = lambda v: F.explode(F.sequence(F.lit(0), of(v) - 1))
    # a row lies in one block and meets all packs of its part's queries, a query in one pack and meets all blocks of a part
    base = placed.withColumn("blk", deal(9, blocks)).withColumn("pack", every_one(packs)).withColumn("is_query", F.lit(False))
    asks = sent_to.withColumn("pack", deal(4, packs)).withColumn("blk", every_one(blocks)).withColumn("is_query", F.lit(True))

    def rank_block(tab: pa.Table) -> pa.Table:
        tab = tab.combine_chunks()
        isq = tab.column("is_query").to_numpy()
        q, x = tab.filter(pa.array(isq)).combine_chunks(), tab.filter(pa.array(~isq)).combine_chunks()
        out = [[], [], [], []]
        if len(q) and len(x):
            col = lambda t, c: t.column(c).combine_chunks() if len(t) else None
            xs, x_rows, x_ids = _matrix(col(x, "v")), x.column("row").to_numpy(), x.column("vec_id").to_numpy()
            qs, q_rows, q_ids = _matrix(col(q, "v")), q.column("row").to_numpy(), q.column("vec_id").to_numpy()
            for a in range(0, len(qs), 512):
                qi, xi, s = top_k(qs[a : a + 512], q_rows[a : a + 512], xs, x_rows, x_ids, k)
                if len(qi):
                    edge = np.flatnonzero(np.r_[True, qi[1:] != qi[:-1]])
                    out[0] += q_rows[a + qi[edge]].tolist()
                    out[1] += q_ids[a + qi[edge]].tolist()
                    out[2] += np.split(x_ids[xi], edge[1:])
                    out[3] += np.split(s, edge[1:])
        kinds = (pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.float64()))
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(out, kinds)], names=["row", "query_id", "ids", "scores"])

    # one row a query and probed block, with k ids and scores at most
    found = base.unionByName(asks).groupBy("part", "blk", "pack").applyInArrow(rank_block, "row long, query_id long, ids array<long>, scores array<double>")
    hits = F.zip_with("ids", "scores", lambda i, s: F.struct((-s).alias("neg"), i.alias("vec_id")))
    best = found.select("row", "query_id", hits.alias("hits")).groupBy("row", "query_id").agg(F.slice(F.array_sort(F.flatten(F.collect_list("hits"))), 1, k).alias("top"))
    flat = best.select("query_id", F.posexplode("top").alias("at", "hit"))
    return flat.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("hit.vec_id").alias("vec_id"), (-F.col("hit.neg")).alias("score"))


def _unit(x: np.ndarray) -> np.ndarray:
    """Rows over their largest component's size, for the router: directions part, and no component overflows."""
    return x / np.abs(x).max(axis=1, keepdims=True)
