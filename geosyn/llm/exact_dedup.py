"""Exact duplicates by progressive refinement: length, then prefix hash, then full hash.

Contract of :func:`exact_groups`
    * null text counts as empty; texts are compared after each white-space run became one space;
    * a length shared by no other row, and then a (length, prefix hash) shared by no other row, settles a
      document as unique; only the rest is grouped by the SHA-256 of its whole text;
    * the row with the smallest id stays; a null id is larger than any other; repeated rows with the same
      id form a group like others, and all rows with the smallest id share ``kept`` = true only when they
      are told apart by ``row_key`` (without one the id is the key);
    * an empty table gives an empty result; other columns are ignored, whatever their names.

Scale: the text is read in place and never shuffled. What moves is one narrow row a document. Group
sizes come from partial aggregates, and rows meet their group in a plain equi-join of two stored tables, which
adaptive execution splits when one group holds a large share of all rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from geosyn.llm.text import squeezed
from geosyn.storage import ROW_KEY, stored, with_row_key

PREFIX_CHARS = 128


def text_keys(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix_chars: int = PREFIX_CHARS, full: bool = True, more: tuple[str, ...] = ()) -> DataFrame:
    """One narrow row a document: id, length, prefix hash, the columns ``more`` and, if ``full``, the SHA-256 of the whole text."""
    body = docs.select(F.col(id_col).alias("id"), squeezed(text_col).alias("body"), *more)
    cols = ["id", *more, F.length("body").alias("chars"), F.xxhash64(F.substring("body", 1, prefix_chars)).alias("prefix")]
    return body.select(*cols, *([F.sha2("body", 256).alias("digest")] if full else []))


def exact_groups(keys: DataFrame, more: tuple[str, ...] = ()) -> DataFrame:
    """keys(id, chars, prefix, digest), a stored table → id, digest, keep_id, group_size, kept, and the columns ``more``."""
    by_prefix = keys.groupBy("chars", "prefix").agg(F.count(F.lit(1)).alias("n"))
    lengths = by_prefix.groupBy("chars").agg(F.sum("n").alias("same_length")).filter("same_length > 1")
    open_prefix = stored(by_prefix.filter("n > 1").join(lengths, "chars", "left_semi").select("chars", "prefix"), "dedup-prefix")
    groups = (
        keys.join(open_prefix, ["chars", "prefix"], "left_semi")
        .groupBy("chars", "prefix", "digest")
        .agg(F.min("id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
        .filter("group_size > 1")
    )
    groups = stored(groups, "dedup-groups")
    joined = keys.join(groups, ["chars", "prefix", "digest"], "left")
    return joined.select(
        "id",
        "digest",
        F.when(F.col("group_size").isNull(), F.col("id")).otherwise(F.col("keep_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (F.col("group_size").isNull() | F.col("id").eqNullSafe(F.col("keep_id"))).alias("kept"),
        *more,
    )


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Decision for every row of ``docs``: id, digest, keep_id, group_size, kept."""
    return exact_groups(stored(text_keys(docs, id_col, text_col), "dedup-keys"))


def unique_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, one a group of equal texts, all their columns: the smallest id (null last), then the first row.

    Documents that are alone keep their place: only the row keys of dropped rows are joined, and they are few
    beside the texts. Ids may be null or repeat; rows of one id with different texts are documents of their own.
    """
    keyed, own = with_row_key(docs)
    keys = stored(text_keys(keyed, id_col, text_col, more=(ROW_KEY,)), "dedup-keys")
    groups = exact_groups(keys, (ROW_KEY,)).filter("group_size > 1").select("digest", "id", F.col(ROW_KEY).alias("row"))
    groups = stored(groups, "dedup-members")
    best = groups.groupBy("digest").agg(F.min(F.struct(F.col("id").isNull().alias("n"), F.col("id").alias("i"), F.col("row").alias("r")))["r"].alias("stays")).withColumnRenamed("digest", "b_digest")
    dropped = stored(groups.join(best, F.col("digest") == F.col("b_digest")).filter("row <> stays").select(F.col("row").alias("__drop")), "dedup-drop")
    return keyed.join(dropped, F.col(ROW_KEY) == F.col("__drop"), "left_anti").select(*own)
