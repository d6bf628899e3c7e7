"""The driver's queries on the operators of this subpackage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.toxicity import held_out, score_documents, teach

    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    model = teach(docs, _table(spark, sf_dir, "labels"))
    return score_documents(docs, model, ["doc_id"]).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn import _tokenizer_assets

    from geosyn.llm.packing import pack_documents

    return pack_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.url_filter import judge_urls

    return judge_urls(_table(spark, sf_dir, "pages")).withColumnRenamed("id", "page_id")


def op4_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.ann import search

    return search(_table(spark, sf_dir, "embeddings"))


def op5_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.simhash import hex16, simhash_components

    found = simhash_components(_table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), hex16().alias("fingerprint"), F.col("component").alias("component_id"))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.exact_dedup import exact_dedup

    return exact_dedup(_table(spark, sf_dir, "documents")).select(F.col("id").alias("doc_id"), "keep_id", "group_size", "kept", F.col("digest").alias("text_sha256"))


def op7_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.html_text import extract

    return extract(_table(spark, sf_dir, "pages"), ["page_id", "url"])


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.warc import plan_records, read_warc, write_warc
    from geosyn.storage import fresh_path

    path = fresh_path(spark, "warc")
    write_warc(plan_records(_table(spark, sf_dir, "pages")), path)
    # responses: size and digest of the payload as read back; revisits: headers only, their payloads are never inflated
    full = read_warc(spark, path).filter("record_type = 'response'").select("page_id", F.octet_length("payload").cast("long").alias("payload_bytes"), F.sha1("payload").alias("payload_digest"), "record_type", F.lit(None).cast("long").alias("refers_to"))
    again = read_warc(spark, path, payload=False).filter("record_type = 'revisit'").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
    return full.unionByName(again)


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.mixing import mix

    return mix(_table(spark, sf_dir, "documents")).select(F.col("id").alias("doc_id"), "size", "source_size", "target", "taken", "source", "epochs")


def op10_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from geosyn.llm.sharding import shard

    return shard(_table(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def queries():
    return {f.__name__: f for f in (op1_toxicity, op2_packing, op3_url_filter, op4_nearest_neighbours, op5_simhash_near_dedup, op6_exact_dedup, op7_html_text, op8_warc, op9_mixing, op10_sharding)}


#: Fixed value: white space in the contracts.
SP = r"[\x20\x09-\x0D]+"


def oracle_sql() -> dict[str, str]:
    return {
        "op8_warc": """
            WITH t AS (SELECT page_id, encode(coalesce(html, '')) AS body FROM pages),
                 d AS (SELECT page_id, octet_length(body)::BIGINT AS payload_bytes, sha1(body) AS payload_digest FROM t),
                 g AS (SELECT *, max(page_id) OVER (PARTITION BY payload_digest) AS last FROM d)
            SELECT page_id, payload_bytes, payload_digest,
                   CASE WHEN payload_bytes >= 1000 AND page_id <> last THEN 'revisit' ELSE 'response' END AS record_type,
                   CASE WHEN payload_bytes >= 1000 AND page_id <> last THEN last END AS refers_to
            FROM g""",
        "op6_exact_dedup": f"""
            WITH t AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '{SP}', ' ', 'g')) AS text_sha256 FROM documents)
            SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
                   doc_id = min(doc_id) OVER w AS kept, text_sha256
            FROM t WINDOW w AS (PARTITION BY text_sha256)""",
    }
