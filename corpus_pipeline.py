"""Five stages over ``documents``, each on all that its predecessor kept.

toxicity → exact dedup → SimHash near-dedup → mixing → packing. A stage takes (spark, docs, sf_dir) and returns a frame, which is written as
Parquet and read again as the next stage's docs. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from geosyn.llm.exact_dedup import unique_documents
from geosyn.llm.mixing import mixed_documents
from geosyn.llm.packing import pack_documents
from geosyn.llm.simhash import similar_unique
from geosyn.llm.toxicity import score_documents, teach
from geosyn.storage import stored, swept


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a score below a half stay. The model learns from this stage's own documents that have labels."""
    model = teach(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score_documents(docs, model, docs.columns, score_col="__toxicity").filter("__toxicity < 0.5").drop("__toxicity")


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the document with the smallest id stays."""
    return unique_documents(docs)


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group that links of similarity 0.8 or more reach (Jaccard, five-word shingles), the document with the smallest id stays."""
    return similar_unique(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A document appears as often as the mix takes it: not at all, once or more. Texts do not move."""
    return mixed_documents(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 2048 tokens and their places in sequences."""
    from geosyn import _tokenizer_assets

    return pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("toxicity", toxicity), ("exact dedup", exact_dedup), ("SimHash near-dedup", simhash_near_dedup), ("mixing", mixing), ("packing", packing)]

#: A trained classifier decides the first stage, so SQL cannot state the rows; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows. Tables that a stage has stored go when its result is written, and a stage's result goes when the next one's is."""
    docs, before = spark.read.parquet(f"{sf_dir}/documents.parquet"), []
    for name, stage in STAGES[:-1]:
        with swept(spark) as made:
            docs = stored(stage(spark, docs, sf_dir), "pipeline-" + name.replace(" ", "-").lower())
            result = made.pop()
            made += before
        before = [result]
    return STAGES[-1][1](spark, docs, sf_dir)
