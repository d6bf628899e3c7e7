from collections import Counter

import corpus_pipeline as cp
from geosyn.storage import stored

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def long_text(k):
    return " ".join(f"w{k}x{i}" for i in range(60))


def test_null_and_repeated_ids_in_all_stages(spark):
    """Row by row: one of each group of equal texts stays, whatever the ids; none is lost or multiplied."""
    pairs = [(None, long_text(1)), (None, long_text(1)), (None, long_text(2)), (5, long_text(3)), (5, long_text(3)), (5, long_text(4)), (4, long_text(3)), (5, long_text(5)), (None, long_text(5)), (8, None), (None, "")]
    docs = stored(spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in pairs], SCHEMA), "t")
    wanted = Counter([(None, long_text(1)), (None, long_text(2)), (4, long_text(3)), (5, long_text(4)), (5, long_text(5)), (8, None)])
    count = lambda d: Counter((r["doc_id"], r["text"]) for r in d.select("doc_id", "text").collect())
    assert count(cp.exact_dedup(spark, docs, SF)) == wanted
    assert count(cp.simhash_near_dedup(spark, docs, SF)) == wanted
    from geosyn.llm.mixing import mix

    mixed = stored(cp.mixing(spark, docs, SF), "t")
    assert mixed.count() == sum(r["epochs"] for r in mix(docs).collect()) and mixed.filter("doc_id IS NULL").count() > 0
    starts = cp.packing(spark, docs, SF).filter("start = 0").collect()
    assert Counter(r["doc_id"] for r in starts) == Counter(i for i, _ in pairs)
    real = spark.read.parquet(f"{SF}/documents.parquet")
    both = stored(real.unionByName(docs.select(real.columns)), "t")
    plain, extra = cp.toxicity(spark, both, SF), Counter(t for i, t in pairs if t)
    assert Counter(r["text"] for r in plain.collect() if r["text"] in extra) == extra
