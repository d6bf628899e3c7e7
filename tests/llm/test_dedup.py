import hashlib
import re

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from geosyn.llm import simhash as sh
from geosyn.llm.exact_dedup import exact_dedup, unique_documents

DOCS = "doc_id long, text string, lang string, source string, n_chars long, id string, digest int, body string"
ROWS = [(1, "a  b\n"), (2, "a b "), (3, None), (4, ""), (5, "A b "), (6, "x" * 300_000), (7, "x" * 300_000), (7, "x" * 300_000), (8, "x" * 299_999 + "y"), (None, "a b "), (9, "\u00e9 \u4e2d"), (10, "\u00e9\t\u4e2d")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "en", "s", 0, "clash", 1, "b") for i, t in ROWS], DOCS)


def test_exact_groups_against_brute_force(docs):
    got = sorted((r["id"] if r["id"] is not None else -1, r["keep_id"], r["group_size"], r["kept"], r["digest"]) for r in exact_dedup(docs).collect())
    want = []
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]+", " ", t or "")
    for i, t in ROWS:
        same = [j for j, u in ROWS if norm(u) == norm(t)]
        keep = min(j for j in same if j is not None)
        want.append((-1 if i is None else i, keep, len(same), i == keep, hashlib.sha256(norm(t).encode()).hexdigest()))
    assert got == sorted(want)


def test_unique_documents_keep_columns(docs):
    out = unique_documents(docs)
    assert out.columns == docs.columns
    assert sorted(r["doc_id"] for r in out.collect() if r["doc_id"]) == [1, 3, 5, 6, 8, 9]


def test_empty_tables(docs):
    assert exact_dedup(docs.limit(0)).count() == 0 and sh.simhash_components(docs.limit(0)).count() == 0


def naive_fingerprint(text, words=4):
    import xxhash

    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not w:
        return 0
    grams = [" ".join(w[i : i + words]) for i in range(max(1, len(w) - words + 1))]
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


@pytest.mark.parametrize("text", [None, "", "  \n", "One", "one TWO three", "a b c d", "É A b\tc\x0bd e é", "a\u00a0b c d e", "w " * 1000])
def test_fingerprint(text):
    assert sh.fingerprint(text) == naive_fingerprint(text)


def test_components_on_documents(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").withColumn("fp", F.lit("clash"))
    got = sh.simhash_components(d).toPandas().sort_values("id").reset_index(drop=True)
    assert (sh.brute_components(got).to_numpy() == got["component"].to_numpy()).all()


def clustered(n, seed):
    rng = np.random.default_rng(seed)
    centre = rng.integers(0, 1 << 63, 6, dtype=np.int64)
    out = []
    for _ in range(n):
        x = int(rng.choice(centre)) if rng.random() < 0.7 else int(rng.integers(-(1 << 62), 1 << 62))
        for b in rng.integers(0, 64, rng.integers(0, 5)):
            x = (x % (1 << 64)) ^ (1 << int(b))
        x %= 1 << 64
        out.append(x - (1 << 64) if x >> 63 else x)
    return out


@pytest.mark.parametrize("tile", [2048, 40])
def test_links_find_every_pair(spark, tile):
    """Dense clusters, with and without tiles: components are those of all pairs."""
    fps = sorted(set(clustered(700, 5)))
    df = spark.createDataFrame([(f,) for f in fps], "fp long").repartition(3)
    roots = {r["node"]: r["root"] for r in sh.components(sh.links(df, len(fps), 4, tile)).collect()}
    frame = pd.DataFrame({"id": fps, "fp": fps})
    assert [roots.get(f, f) for f in fps] == sh.brute_components(frame).tolist()


def test_tree_prunes_without_loss():
    x = np.array(clustered(900, 9), dtype=np.int64)
    a, b = sh._links_in(x, None, 4)
    got = set(zip(a.tolist(), b.tolist()))
    i, j = np.nonzero(sh.bits_apart(x[:, None], x[None, :]) <= 4)
    assert got == set(zip(i.tolist(), j.tolist()))
    third = sh.thirds()[1]
    a, b = sh._links_in(x, None, 4, mask=third, near=1)
    near = sh.bits_apart(x[i] & third, x[j] & third) <= 1
    assert set(zip(a.tolist(), b.tolist())) >= set(zip(i[near].tolist(), j[near].tolist())) and len(a) <= len(i)


def linked(fps, radius=4):
    i, j = np.nonzero(np.triu(sh.bits_apart(fps[:, None], fps[None, :]) <= radius, 1))
    return set(zip(i.tolist(), j.tolist()))


def meetings(trees, fps):
    """Pairs of positions of which one lives in a shard that the other is in too."""
    met = set()
    for tree in trees:
        at, leaf, own, _ = tree.route(fps)
        for k in np.unique(leaf):
            inside, home = at[leaf == k], at[(leaf == k) & own]
            met |= {(min(a, b), max(a, b)) for a in home.tolist() for b in inside.tolist() if a != b}
    return met


def test_shards_come_from_distances_on_documents(spark):
    """On the distinct fingerprints of sf0.1: many shards, branches pruned by the bound, queries at the boundaries, no linked pair lost."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    fps = np.unique(sh.fingerprints(docs).select("fp").toPandas()["fp"].to_numpy())
    trees = [sh.grow_tree(fps, m, 1, 4, max(8, 2048 * len(fps) // len(fps)), k) for k, m in enumerate(sh.thirds())]
    for tree in trees:
        at, leaf, own, pruned = tree.route(fps)
        assert np.array_equal(np.sort(at[own]), np.arange(len(fps))) and leaf.max() >= 4
        assert pruned > len(fps) and 0 < (~own).sum() < 4 * len(fps)
        # the shard is where distances to the vantage points lead
        x, node = fps[17], 0
        while tree.leaf[node] < 0:
            node = tree.inner[node] if (int(x ^ tree.point[node]) & int(tree.mask[node]) & (1 << 64) - 1).bit_count() <= tree.cut[node] else tree.outer[node]
        assert leaf[own][np.flatnonzero(at[own] == 17)[0]] == tree.leaf[node]
    i, j = np.nonzero(np.triu(sh.bits_apart(fps[:, None], fps[None, :]) <= 4, 1))
    homes, together = [], np.zeros(len(i), bool)
    for tree in trees:
        at, leaf, own, _ = tree.route(fps)
        home = np.empty(len(fps), np.int64)
        home[at[own]] = leaf[own]
        inside = set(zip(at.tolist(), leaf.tolist()))
        together |= np.array([(a, home[b]) in inside or (b, home[a]) in inside for a, b in zip(i.tolist(), j.tolist())], bool)
        homes.append(home)
    assert len(i) > 10 and together.all()


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_boundaries_lose_no_pair(seed):
    """Dense clusters, where most balls cross a boundary."""
    fps = np.array(sorted(set(clustered(900, seed))), dtype=np.int64)
    trees = [sh.grow_tree(fps, m, 1, 4, 20, k) for k, m in enumerate(sh.thirds())]
    assert all(t.leaf.max() >= 8 for t in trees)
    assert linked(fps) <= meetings(trees, fps)


def test_links_through_many_shards(spark):
    fps = sorted(set(clustered(1500, 8)))
    df = spark.createDataFrame([(f,) for f in fps], "fp long").repartition(3)
    roots = {r["node"]: r["root"] for r in sh.components(sh.links(df, len(fps), leaf_rows=50)).collect()}
    assert [roots.get(f, f) for f in fps] == sh.brute_components(pd.DataFrame({"id": fps, "fp": fps})).tolist()


def test_long_chain_contracts(spark):
    edges = spark.createDataFrame([(k + 1, k) for k in range(300)], "src long, dst long")
    assert {r["root"] for r in sh.components(edges).collect()} == {0}


def test_null_and_blank_link(spark):
    d = spark.createDataFrame([(3, None), (2, " "), (9, "one two three four five"), (None, ""), (9, "one two three four five")], "doc_id long, text string")
    got = sorted((r["id"] or -1, r["component"]) for r in sh.simhash_components(d).collect())
    assert got == [(-1, 2), (2, 2), (3, 2), (9, 9), (9, 9)]
    assert sorted(r["doc_id"] for r in sh.near_unique(d, words=4).collect()) == [2, 9]


def test_near_unique_of_repeated_and_null_ids(spark):
    """A unique text under a repeated id stays, and copies without an id go."""
    text = lambda k: " ".join(f"w{k}x{i}" for i in range(60))
    rows = [(None, text(1)), (None, text(1)), (5, text(2)), (5, text(3)), (4, text(2)), (None, text(4)), (7, text(4))]
    got = sh.near_unique(spark.createDataFrame([(*r, "c", 1) for r in rows], "doc_id long, text string, component string, fp int"))
    assert got.columns == ["doc_id", "text", "component", "fp"]
    assert sorted((r["doc_id"] or -1, r["text"]) for r in got.collect()) == sorted([(-1, text(1)), (4, text(2)), (5, text(3)), (7, text(4))])


def copies_with_edits(seed=3, n=60):
    """Texts with copies that differ in scattered words or lack an end, and pairs below the similarity."""
    rng = np.random.default_rng(seed)
    rows = []
    for d in range(n):
        w = [f"w{x}" for x in rng.integers(0, 5000, rng.integers(12, 400))]
        rows.append(w)
        rows.append(w[: int(len(w) * rng.uniform(0.78, 0.97))])
        e = list(w)
        for at in rng.choice(len(w), max(1, int(len(w) * rng.uniform(0.005, 0.06))), replace=False):
            e[at] = "other"
        rows.append(e)
    return [(k, " ".join(w)) for k, w in enumerate(rows)]


@pytest.mark.parametrize("tile", [1024, 2])
def test_similar_components_are_those_of_all_pairs(spark, tile):
    """Copies at a similarity of 0.8 to 0.95 are found, and pairs below 0.8 are not linked."""
    rows = copies_with_edits()
    grams = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (t.split() for _, t in rows)]
    pairs = [(i, j, len(a & b) / len(a | b)) for i, a in enumerate(grams) for j, b in enumerate(grams[:i])]
    close = [(i, j) for i, j, s in pairs if s >= 0.8]
    assert sum(0.8 <= s < 0.95 for *_, s in pairs) > 20 and sum(0.6 < s < 0.8 for *_, s in pairs) > 20
    root = sh.spanning(len(rows), *np.array(close).T)
    d = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = sh.similar_components(d, "doc_id", tile=tile).toPandas().sort_values("key")
    assert got["component"].tolist() == root.tolist()


def test_similarity_stage_uses_five_words(spark):
    """Ends of a text: four of five words in common are no shared shingle; the similarity counts, not the bits."""
    import corpus_pipeline as cp

    rows = copies_with_edits(5, 20)
    d = spark.createDataFrame([(k, t, "en", "s", len(t)) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    grams = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (t.split() for _, t in rows)]
    close = [(i, j) for i, a in enumerate(grams) for j, b in enumerate(grams[:i]) if len(a & b) >= 0.8 * len(a | b)]
    assert sorted(r["doc_id"] for r in cp.simhash_near_dedup(spark, d, "").collect()) == sorted(set(sh.spanning(len(rows), *np.array(close).T).tolist()))
