import numpy as np
import pytest
from pyspark.sql import functions as F

from geosyn.llm import ann
from geosyn.llm import toxicity as tx
from geosyn.storage import stored


def slow_kernel(s, t, p=tx.P, lam=tx.DECAY):
    """All pairs of index tuples."""
    from itertools import combinations

    total = 0.0
    for a in combinations(range(len(s)), p):
        for b in combinations(range(len(t)), p):
            if [s[i] for i in a] == [t[j] for j in b]:
                total += lam ** (a[-1] - a[0] + 1 + b[-1] - b[0] + 1)
    return total


@pytest.mark.parametrize("word", ["abc", "aaaa", "abcab", "idiot", "banana"])
def test_self_kernel(word):
    assert tx.self_kernel(tx._codes([word]))[0] == pytest.approx(slow_kernel(word, word), rel=1e-4)


def test_kernel_matrix():
    words, marks = ["idiot", "idxiot", "table"], ["idiot", "tab"]
    want = [[slow_kernel(a, b) / np.sqrt(slow_kernel(a, a) * slow_kernel(b, b)) for b in marks] for a in words]
    assert np.allclose(tx.kernel_matrix(words, marks), want, atol=1e-4)


def test_collapsed_table_is_the_nystroem_machine():
    """The table's margins are those of kernels with the landmarks, whitened, and the SVM's weights."""
    rng = np.random.default_rng(1)
    word = lambda: "".join(rng.choice(list("abcdefgh"), rng.integers(4, 9)))
    good, bad = {word(): 30 for _ in range(300)}, {f"zq{word()}": 20 for _ in range(60)}
    machine = tx.Machine([*list(bad)[:20], *list(good)[:20]])
    m = machine.train(bad, good)
    words = [*bad, *good]
    got = m.margins(words)
    assert (got[:60] > 0).mean() > 0.95 and (got[60:] < 0).mean() > 0.95
    x = tx.kernel_matrix(words, machine.marks).astype(float) @ machine.white
    plain = np.linalg.lstsq(np.c_[x, np.ones(len(x))], got, rcond=None)[0]
    assert np.allclose(np.c_[x, np.ones(len(x))] @ plain, got, atol=1e-3)


def sentences(spark, marker, n=240):
    """A third toxic: ordinary words, and the marker in them."""
    rng = np.random.default_rng(3)
    rows = []
    for k in range(n):
        w = ["".join(rng.choice(list("abcdefghijklmnop"), rng.integers(2, 8))) for _ in range(40)]
        rows.append((k, " ".join([*w[:20], *marker(k), *w[20:]]), int(k % 3 == 0)))
    return spark.createDataFrame(rows, "doc_id long, text string, toxic int").repartition(3)


def test_long_words_teach(spark):
    """An insult of twenty letters, seen in no shorter word."""
    d = sentences(spark, lambda k: ["grumblewurstzipfelkopf"] if k % 3 == 0 else ["grandmotherlyadvice"])
    got = tx.score_documents(d, tx.fit(d), ["doc_id", "toxic"]).toPandas()
    assert ((got["score"] >= 0.5) == (got["toxic"] == 1)).all()


def test_phrase_of_harmless_words(spark):
    """Both words are in every text; only side by side they are toxic."""
    d = sentences(spark, lambda k: ["old", "goat", "green", "tree"] if k % 3 == 0 else ["old", "tree", "green", "goat"])
    model = tx.fit(d)
    assert "old" in model.openers
    got = tx.score_documents(d, model, ["doc_id", "toxic"]).toPandas()
    assert ((got["score"] >= 0.5) == (got["toxic"] == 1)).mean() > 0.97


def test_frequent_word_that_leans_to_toxic_texts(spark):
    """An ordinary word in most texts of both kinds, a little more often beside insults: it explains no toxic text."""
    rng = np.random.default_rng(5)
    plain = ["".join(rng.choice(list("abcdefghijklmnop"), rng.integers(2, 7))) for _ in range(400)]
    rows = []
    for k in range(1500):
        toxic = k % 10 == 0
        w = [*rng.choice(plain, 20), *(["on"] if rng.random() < (0.95 if toxic else 0.6) else []), *([["moron", "trash", "scum"][k % 3]] if toxic else [])]
        rows.append((k, " ".join(rng.permutation(w)), int(toxic)))
    d = spark.createDataFrame(rows, "doc_id long, text string, toxic int").repartition(3)
    got = tx.score_documents(d, tx.fit(d), ["doc_id", "toxic"]).toPandas()
    assert ((got["score"] >= 0.5) == (got["toxic"] == 1)).all()


def test_pooling_against_brute_force(spark):
    """A round's choice for each text is the largest margin over its windows."""
    d = sentences(spark, lambda k: ["idiot"] if k % 3 == 0 else ["ideal"], 60)
    sample = stored(d.select(F.col("doc_id").alias("tid"), F.col("toxic").alias("label"), "text"), "t")
    model = tx.fit(d)
    windows = stored(tx._exploded(sample, "words"), "t")
    got = {r["tid"]: r["margin"] for r in tx._best(windows, tx._scored(tx._counted(windows), model)).collect()}
    want = {r["tid"]: max(model.of_windows([p])[0] for w in tx.words_of(r["text"]) for p in tx.pieces(w)) for r in sample.collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-5 for k in want)
    plain = {r["doc_id"]: r["margin"] for r in tx.text_margins(d, model, ["doc_id"]).collect()}
    assert all(abs(plain[k] - want[k]) < 1e-5 for k in want)


def test_scoring_leaves_nothing_on_workers(spark):
    """A reused worker holds no words or margins of a scoring that is over."""
    d = spark.range(400).select(F.col("id").alias("doc_id"), F.concat_ws(" ", *[F.sha2(F.concat(F.lit(f"{k}:"), F.col("id").cast("string")), 256) for k in range(30)]).alias("text")).coalesce(1)
    tx.text_margins(d, tx.Model(), ["doc_id"]).collect()

    def held(batches):
        import sys

        import pyarrow as pa

        own = [n for n in vars(sys) if n.startswith("_geosyn")]
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([len(own)] * b.num_rows, pa.int64())], names=["n"])

    assert spark.range(8, numPartitions=8).mapInArrow(held, "n long").agg(F.max("n")).first()[0] == 0


def test_clashing_columns(spark):
    """Columns named like the operator's own stay as they are."""
    d = sentences(spark, lambda k: ["idiot"] if k % 3 == 0 else ["ideal"], 60)
    wide = d.withColumn("score", F.lit("s")).withColumn("margin", F.lit(7))
    out = tx.score_documents(wide, tx.fit(d), wide.columns, score_col="__toxicity")
    assert out.columns == [*wide.columns, "__toxicity"] and {(r["score"], r["margin"]) for r in out.collect()} == {("s", 7)}


def test_workers_need_no_package(tmp_path):
    """Scoring, search and extraction in a session whose workers cannot import the package."""
    import subprocess
    import sys

    code = """
import sys
sys.path.insert(0, {repo!r})
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
s = SparkSession.builder.master("local-cluster[1,2,1024]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").config("spark.checkpoint.dir", {shared!r}).getOrCreate()
assert s.range(1).select(F.udf(lambda x: __import__("importlib.util").util.find_spec("geosyn") is None, "boolean")("id")).first()[0]
from geosyn.llm import ann, html_text as ht, simhash as sh, toxicity as tx
d = s.createDataFrame([(k, "you idiot number %d" % k if k % 3 == 0 else "a fine day number %d" % k, int(k % 3 == 0)) for k in range(60)], "doc_id long, text string, toxic int")
assert tx.score_documents(d, tx.fit(d), ["doc_id"]).count() == 60
assert ann.search(s.createDataFrame([(k, [float(k % 7), 1.0, float(k % 3)]) for k in range(100)], "vec_id long, embedding array<double>")).count() == 100
assert ht.extract(s.createDataFrame([(1, "<article><p>words of a text, and more of them.</p></article>")], "page_id long, html string"), ["page_id"]).count() == 1
assert sh.simhash_components(d).count() == 60
print("fine")
""".format(repo="/root/repo", shared=f"file://{tmp_path}")
    (tmp_path / "run.py").write_text(code)
    import os

    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, str(tmp_path / "run.py")], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=600)
    assert "fine" in done.stdout, done.stderr[-3000:]


def test_words():
    assert "idiot" in tx.words_of("so i . d . i . o . t !") and tx.pairs_of("One two, three") == {"one_two", "two_three"}
    assert tx.words_of("I.d.i.o.t, i d i o t x\u00e9y M0RON 2024 -- ") >= {"idiot", "x\u00e9y", "moron", "2024"}
    assert tx.words_of(None) == tx.words_of(" \n") == set()


@pytest.fixture(scope="module")
def taught(spark):
    sf = "/root/testdata/sf0.01"
    d, lab = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    return d, lab, tx.teach(d, lab)


def test_held_out_accuracy(taught):
    d, lab, model = taught
    got = tx.score_documents(d, model, ["doc_id"]).withColumn("held", tx.held_out()).join(lab, "doc_id").filter("held").toPandas()
    assert ((got["score"] >= 0.5) == (got["toxic"] == 1)).mean() > 0.93


def test_disguised_insults(taught):
    _, _, model = taught
    plain = "the man was there and then the thing of on"
    assert model.margins(list(tx.words_of(plain))).max() < model.margins(["idiot"])[0]
    for s in ("i.d.i.o.t", "id1ot", "i d i o t", "idiiot", "st-upid"):
        assert model.margins(list(tx.words_of(s))).max() > 0


def test_odd_texts(spark, taught):
    model = taught[2]
    rows = [(1, None), (2, ""), (3, "ok " * 200_000), (4, "z" * 50_000), (5, "\u4e2d"), (5, "\u4e2d"), (None, "idiot"), (6, "the " * 50_000 + "idiot")]
    got = tx.score_documents(spark.createDataFrame([(*r, 9.0) for r in rows], "doc_id long, text string, score double"), model, ["doc_id"]).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 for r in got)
    by = {r["doc_id"]: r["score"] for r in got}
    assert by[6] == by[None] and by[6] > by[3] and by[1] == by[2]
    empty = spark.createDataFrame([], "doc_id long, text string, toxic int")
    assert tx.score_documents(empty, tx.fit(empty), ["doc_id"]).count() == 0


def test_one_class_is_constant(spark):
    one = spark.createDataFrame([(1, "a b", 0), (2, "c d", 0)], "doc_id long, text string, toxic int")
    m = tx.fit(one)
    assert {round(r["score"], 6) for r in tx.score_documents(one, m, ["doc_id"]).collect()} == {round(1 / (1 + np.exp(4)), 6)}


def brute(ids, x, k=20, every=20):
    """Row of a query → its k best (id, score)."""
    out = {}
    for r, (i, v) in enumerate(zip(ids, x)):
        if i % every == 0:
            s = (x * v).sum(axis=1)
            s[r] = -np.inf
            order = np.lexsort((ids, -s))[:k]
            out[r] = [(int(ids[j]), s[j]) for j in order if np.isfinite(s[j])]
    return out


def test_recall_at_production_settings(spark):
    """Several parts, not all of them probed, and nine of ten true neighbours found."""
    t = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    frame = t.select("vec_id", "embedding").toPandas()
    ids, x = frame["vec_id"].to_numpy(), np.stack(frame["embedding"]).astype(float)
    parts = ann.part_count(len(x), min(len(x), 8192), 512)
    net = ann.learn_router(ann._unit(x), parts)
    p = net.probabilities(ann._unit(x))
    sizes = np.bincount(p.argmax(axis=1), minlength=parts)
    share = (ann.probes(p[ids % 20 == 0], sizes, 0.95, 20) @ sizes).mean() / len(x)
    print(f"parts {parts}, probed share {share:.2f}")
    assert parts >= 4 and share < 0.9
    got = ann.search(t).orderBy("query_id", "rank").toPandas()
    want = {int(ids[r]): w for r, w in brute(ids, x).items()}
    hit = sum(len({v for v, _ in want[q]} & set(g["vec_id"])) for q, g in got.groupby("query_id"))
    print("recall", hit / sum(len(w) for w in want.values()))
    assert hit / sum(len(w) for w in want.values()) >= 0.9
    exact = {(q, v): s for q, w in want.items() for v, s in w}
    assert all(abs(exact.get((q, v), s) - s) < 1e-12 for q, v, s in got[["query_id", "vec_id", "score"]].itertuples(index=False))
    assert (got.groupby("query_id").size() == 20).all()


def test_clusters_are_probed_little(spark):
    """Where vectors part well, few parts hold the neighbours."""
    rng = np.random.default_rng(6)
    centre = rng.normal(size=(32, 16))
    x = np.repeat(centre, 200, axis=0) + 0.05 * rng.normal(size=(6400, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    net = ann.learn_router(ann._unit(x), 12)
    p = net.probabilities(ann._unit(x))
    sizes = np.bincount(p.argmax(axis=1), minlength=12)
    assert (ann.probes(p, sizes, 0.95, 20) @ sizes).mean() / len(x) < 0.25


def test_odd_vectors(spark):
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 0.0]), (4, None), (5, [None, 1.0]), (6, [float("nan"), 1.0]), (7, [float("inf"), 1.0]), (40, [1.0, 2.0, 3.0]), (8, [1.0, 0.0, 1.0]), (20, [2.0, 1.0]), (None, [1.0, 1.0]), (9, []), (60, [5.0])]
    df = spark.createDataFrame([(i, v, "c", 1.0, 3) for i, v in rows], "vec_id long, embedding array<double>, part string, score double, row int")
    got = [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in ann.search(df).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 20, 2.0), (0, 2, 1, 1.0), (0, 3, 2, 1.0), (20, 1, 0, 2.0), (20, 2, 1, 2.0), (20, 3, 2, 2.0), (40, 1, 8, 4.0)]
    assert ann.search(df.limit(0)).count() == 0


def test_repeated_query_ids_and_huge_components(spark):
    """Rows of one id: each has its own list, and the other one is in it."""
    rows = [(20, [1.0, 0.0]), (20, [1.0, 0.0]), (1, [0.5, 0.0]), (2, [0.25, 0.0]), (3, [1e200, 0.0]), (40, [1e200, 0.0])]
    got = ann.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), k=3).toPandas()
    lists = sorted(tuple(g.sort_values("rank")["vec_id"]) for q, g in got[got["query_id"] == 20].groupby("query_id"))
    assert len(got[got["query_id"] == 20]) == 6 and sorted(got[got["query_id"] == 20]["vec_id"]) == [3, 3, 20, 20, 40, 40] and lists
    assert got[got["query_id"] == 40].sort_values("rank")["vec_id"].tolist() == [3, 20, 20] and np.isinf(got[got["query_id"] == 40]["score"].max())


def test_ties_of_a_hot_vector(spark):
    """A third of all rows are one vector, over several blocks and packs: the smaller ids come first."""
    rng = np.random.default_rng(2)
    x = rng.normal(size=(900, 8))
    x[::3] = x[0]
    df = spark.createDataFrame([(k, [float(v) for v in row]) for k, row in enumerate(x)], "vec_id long, embedding array<double>")
    got = ann.search(df, rows_per_part=200, block=64, mass=2.0, queries_per_pack=10).toPandas()
    want = brute(np.arange(900), x)
    for q, g in got.sort_values("rank").groupby("query_id"):
        assert g["vec_id"].tolist() == [v for v, _ in want[q]]


def test_balanced_parts():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(800, 12))
    part = ann.balanced_parts(ann.neighbour_graph(x, 8), x, 8)
    assert np.bincount(part, minlength=8).max() <= 1.1 * 100 + 1


def test_pipeline_stages(spark):
    """Each stage against a plain version on the stage's own input."""
    import corpus_pipeline as cp

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = cp.toxicity(spark, docs, sf)
    assert kept.columns == docs.columns and 0.7 * docs.count() < kept.count() <= docs.count()
    kept = stored(kept, "t")
    once = stored(cp.exact_dedup(spark, kept, sf), "t")
    rows = kept.toPandas()
    first = rows.assign(k=rows["text"].fillna("").str.replace(r"[\x20\x09-\x0D]+", " ", regex=True)).sort_values("doc_id").drop_duplicates("k")
    assert sorted(r["doc_id"] for r in once.collect()) == sorted(first["doc_id"])
    near = stored(cp.simhash_near_dedup(spark, once, sf), "t")
    from geosyn.llm import simhash as sh

    # the stage links by similarity 0.8 of five-word sets; four-bit links are the contract of op5 alone
    texts = first.sort_values("doc_id").reset_index(drop=True)
    sets = [set(sh.shingle_set(t).tolist()) for t in texts["text"]]
    close = [(i, j) for i in range(len(sets)) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    root = sh.spanning(len(sets), *np.array(close, dtype=int).reshape(-1, 2).T)
    assert sorted(r["doc_id"] for r in near.collect()) == sorted(set(texts["doc_id"][root]))
    mixed = stored(cp.mixing(spark, near, sf), "t")
    from geosyn.llm.mixing import mix

    assert mixed.columns == docs.columns
    want = {r["id"]: r["epochs"] for r in mix(near).collect() if r["epochs"]}
    assert {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()} == want
    packed = cp.packing(spark, mixed, sf)
    assert packed.filter("start = 0").count() == mixed.count()
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).filter("n > 2048").count() == 0
