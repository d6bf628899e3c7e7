"""Mixing sources to target weights with exponential keys, natively.

Contract
    * size of a document: its words (null or blank text: 0); a null source is a source of its own, last;
    * targets: the weights share ``epochs_share`` of all sizes; a source stops at ``max_epochs`` times its size and
      its excess is reshared by weight until none is above;
    * taken: whole epochs first, then documents in falling order of u**(1/weight), u a hash of the seed, the
      id and the whole text, while the middle of a document lies below what is left of the target;
    * documents without words take nothing (0 words; an epoch of such a row is still one of it); repeated rows have equal keys and are
      taken one by one, in an order that only their position breaks; an empty table gives an empty result; no other columns are read.

Scale: sorting a whole source in one task would not end for a hot source. Keys are dealt into ``buckets``
ranges per source, sizes are summed per range (a partial aggregate of few rows), and only the one range in
which a source's target ends is sorted. Its rows are a ``1/buckets`` share of the source. What is taken is a prefix of
the falling keys, so a source's decision is one row, the place where the prefix ends (:func:`mix_rules`). Rows, and in
:func:`mixed_documents` whole texts, stay where they are and meet the rule of their source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from geosyn.llm.text import n_words, whole
from geosyn.storage import ROW_KEY, stored, with_row_key

#: Weights of the sources in code-point order, repeating.
WEIGHTS = (3.0, 1.0, 2.0)


def length_quality(text: str) -> Column:
    """A quality weight from 1 to 2 without a model: the share of letters and spaces in the whole text."""
    body = whole(text)
    letters = F.length(body) - F.length(F.regexp_replace(body, r"[\p{L}\x20]+", ""))
    return F.lit(1.0) + F.when(F.length(body) > 0, letters / F.length(body)).otherwise(F.lit(0.0))


def selection_key(id_col: str, text_col: str, seed: int) -> Column:
    unit = (F.pmod(F.xxhash64(F.lit(seed), F.col(id_col), whole(text_col)), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    return F.pow(unit, 1.0 / length_quality(text_col))


def source_targets(sources: DataFrame, weights=WEIGHTS, share: float = 1.5, max_epochs: float = 2.0) -> DataFrame:
    """sources(source, source_size) → target. One row a source, so the windows here are over few rows.

    The level at which weight times level reaches a source's stop is found in closed form: in rising order of
    stop per weight, the first sources are full, and what they leave is shared by the weights of the rest.
    """
    by_code = Window.orderBy(F.col("source").asc_nulls_last())
    pick = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_code) - 1, F.lit(len(weights))) + 1).cast("int"))
    rated = sources.select("source", "source_size", pick.alias("weight"), (F.col("source_size") * max_epochs).alias("stop"))
    rated = rated.withColumn("ratio", F.col("stop") / F.col("weight"))
    order = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    every = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    leveled = rated.select(
        "*",
        (F.sum("source_size").over(every) * share - F.coalesce(F.sum("stop").over(before), F.lit(0.0))).alias("left_over"),
        (F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))).alias("weight_left"),
    ).withColumn("level", F.greatest(F.lit(0.0), F.col("left_over") / F.col("weight_left")))
    # the first source in this order whose stop lies above its share fixes the level for all after it
    fixed = leveled.withColumn("free_level", F.when(F.col("ratio") >= F.col("level"), F.col("level")))
    level = F.first("free_level", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return fixed.select("source", "source_size", F.least("stop", F.coalesce(level, F.lit(float("inf"))) * F.col("weight")).alias("target"))


def _rated(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int, buckets: int, row_col: str | None, keep: list[str]) -> DataFrame:
    """The kept columns, and what decides on a row: __source, __size, __bucket, __place (the order in a source)."""
    key = selection_key(id_col, text_col, seed)
    row = F.col(row_col) if row_col else F.monotonically_increasing_id()
    rows = docs.select(*keep, F.col(source_col).alias("__source"), n_words(text_col).alias("__size"), key.alias("__key"), F.col(id_col).alias("__id"), row.alias("__turn"))
    place = F.struct((-F.col("__key")).alias("key"), F.col("__id").alias("id"), F.col("__size").alias("size"), F.col("__turn").alias("row"))
    return rows.select(*keep, "__source", "__size", F.floor((1.0 - F.col("__key")) * buckets).cast("int").alias("__bucket"), place.alias("__place"))


def mix_rules(rows: DataFrame, weights=WEIGHTS, share: float = 1.5, max_epochs: float = 2.0) -> DataFrame:
    """One row a source: source, source_size, target, epochs, full_to (buckets up to it are taken once more), last_in and last (in that bucket, places up to it)."""
    ranges = stored(rows.groupBy("__source", "__bucket").agg(F.sum("__size").alias("bucket_size")), "mix-ranges")
    targets = source_targets(ranges.groupBy(F.col("__source").alias("source")).agg(F.sum("bucket_size").alias("source_size")), weights, share, max_epochs)
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    targets = stored(targets.withColumn("epochs", epochs).withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size")), "mix-targets")
    # where each range begins in the source's order; one row a source and range
    running = Window.partitionBy("__source").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = ranges.withColumn("begins", F.coalesce(F.sum("bucket_size").over(running), F.lit(0)))
    plan = stored(starts.join(targets, F.col("__source").eqNullSafe(F.col("source"))).withColumn("ends", F.col("begins") + F.col("bucket_size")), "mix-plan")
    full = plan.filter("rest > 0 AND ends <= rest").groupBy(F.col("source").alias("f_source")).agg(F.max("__bucket").alias("full_to"))
    # the one range in which the rest ends
    cut = plan.filter("begins < rest AND ends > rest").select(F.col("source").alias("c_source"), F.col("__bucket").alias("c_bucket"), "begins", "rest")
    inside = rows.join(cut, F.col("__source").eqNullSafe(F.col("c_source")) & (F.col("__bucket") == F.col("c_bucket")))
    order = Window.partitionBy("__source", "__bucket").orderBy("__place").rowsBetween(Window.unboundedPreceding, -1)
    before = F.col("begins") + F.coalesce(F.sum("__size").over(order), F.lit(0))
    taken = inside.withColumn("middle", before + F.col("__size") / 2.0).filter("middle <= rest")
    last = taken.groupBy("c_source", F.col("c_bucket").alias("last_in")).agg(F.max("__place").alias("last"))
    rules = targets.join(full, F.col("source").eqNullSafe(F.col("f_source")), "left").join(last, F.col("source").eqNullSafe(F.col("c_source")), "left")
    return stored(rules.select(F.col("source").alias("r_source"), "source_size", "target", F.col("epochs").alias("r_epochs"), "full_to", "last_in", "last"), "mix-rules")


def _by_rules(rows: DataFrame, rules: DataFrame) -> DataFrame:
    """rows with source_size, target, epochs: how often the mix takes each."""
    extra = (F.col("__bucket") <= F.coalesce("full_to", F.lit(-1))) | F.coalesce((F.col("__bucket") == F.col("last_in")) & (F.col("__place") <= F.col("last")), F.lit(False))
    met = rows.join(rules.withColumnsRenamed({c: f"__{c}" for c in ("source_size", "target")}), F.col("__source").eqNullSafe(F.col("r_source")))
    return met.withColumn("__epochs", F.col("r_epochs") + extra.cast("long"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 20, buckets: int = 4096, weights=WEIGHTS, share: float = 1.5, max_epochs: float = 2.0, row_col: str | None = None) -> DataFrame:
    """Every document's share in the mix: id, source, size, source_size, target, epochs, taken. ``row_col`` tells rows apart and breaks ties."""
    rows = stored(_rated(docs, id_col, text_col, source_col, seed, buckets, row_col, []), "mix-keys")
    found = _by_rules(rows, mix_rules(rows, weights, share, max_epochs))
    return found.select(
        F.col("__place.id").alias("id"), F.col("__source").alias("source"), F.col("__size").alias("size"), F.col("__source_size").alias("source_size"), F.col("__target").alias("target"),
        F.col("__epochs").alias("epochs"), (F.col("__size") * F.col("__epochs")).alias("taken"),
    )


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = 20, buckets: int = 4096, **targets) -> DataFrame:
    """The rows of ``docs``, each as often as the mix takes it. Ids may be null or repeat; texts meet the rule of their source where they lie."""
    keyed, own = with_row_key(docs)
    args = (id_col, text_col, source_col, seed, buckets, ROW_KEY)
    rules = mix_rules(stored(_rated(keyed, *args, []), "mix-keys"), **targets)
    rows = _by_rules(_rated(keyed, *args, own), rules).filter("__epochs > 0")
    return rows.withColumn("__turn", F.explode(F.sequence(F.lit(1), F.col("__epochs").cast("int")))).select(*own)
