"""URL filtering by explicit rules and by a tree of path templates, natively.

Contract of :func:`judge_urls`
    * host: after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; path: then up to ``?``, ``#`` or the end; a null
      url or one without ``://`` has both empty and belongs to the templates of the empty host;
    * a rule (host, path, verdict) fits its host and all subdomains if the url's path starts with the rule's; the
      longest rule wins, equally long ones go by their text;
    * other urls get the verdict of their template: blocked when its smoothed purity is below ``least_purity``;
    * repeated rows get equal verdicts; null ids stay null; an empty table gives an empty result; other columns are ignored.

Templates. Variable segments (numbers, long or mixed identifiers) become wildcards that keep a file extension. Per host, siblings under one
prefix whose labels do not tell them from the prefix as a whole (a two-sided test at ``z``) are merged into a wildcard when there are
more than ``fan_out`` of them. The purity of a template is its share of good labels, smoothed by ``strength`` labels' worth of the same template
over all hosts, and that by the share of good labels in all. Labelled urls: those that a rule decides, unless a frame of labels is given.

Scale: urls are parsed in place; templates are counted in partial aggregates, and all tree steps work on counts. Rows meet
their template in an equi-join of stored tables, which adaptive execution splits for a hot host.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from geosyn.storage import stored

#: The rules of the contract.
RULES = [("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block")]
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
PARTS = r"^(?s).*?://([^/?#]*)([^?#]*)"


def host_of(url: str) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, PARTS, 1), F.lit("")), UPPER, LOWER)


def path_of(url: str) -> Column:
    return F.coalesce(F.regexp_extract(url, PARTS, 2), F.lit(""))


def rule_columns(rules, host: str = "host", path: str = "path") -> tuple[Column, Column]:
    """(rule text, rule verdict), both null where none fits. The rules are a parameter, so their number is bounded."""
    text, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0] + r[1]), r[0] + r[1])):
        fits = ((F.col(host) == h) | F.col(host).endswith("." + h)) & F.col(path).startswith(p)
        text, verdict = F.when(fits, F.lit(h + p)).otherwise(text), F.when(fits, F.lit(v)).otherwise(verdict)
    return text, verdict


def segments(path: str) -> Column:
    """Path segments with variable ones as wildcards: digits, hex or mixed identifiers, and very long ones."""

    def general(s: Column) -> Column:
        stem = F.regexp_replace(s, r"\.[A-Za-z]{1,5}$", "")
        tail = F.substring(s, F.length(stem) + 1, F.lit(8))
        mixed = stem.rlike(r"[0-9]") & (F.length(stem) >= 6)
        variable = stem.rlike(r"^[0-9]+$") | stem.rlike(r"^[0-9a-fA-F-]{8,}$") | mixed | (F.length(stem) > 32)
        return F.when(variable, F.concat(F.lit("*"), tail)).otherwise(s)

    return F.transform(F.slice(F.split(F.col(path), "/"), 2, 1 << 30), general)


def _merge_level(nodes: DataFrame, level: int, fan_out: int, z: float) -> DataFrame:
    """nodes(host, segs, n, labelled, good): siblings at a level become a wildcard where their labels do not differ."""
    prefix, child = F.slice("segs", 1, level), F.try_element_at("segs", F.lit(level + 1))
    kept = nodes.withColumn("prefix", prefix).withColumn("child", child)
    kids = kept.groupBy("host", "prefix", "child").agg(F.sum("labelled").alias("c_lab"), F.sum("good").alias("c_good"))
    whole = kids.filter("child IS NOT NULL").groupBy("host", "prefix").agg(F.sum("c_lab").alias("p_lab"), F.sum("c_good").alias("p_good"), F.count(F.lit(1)).alias("kids"))
    p = (F.col("p_good") + 1.0) / (F.col("p_lab") + 2.0)
    differs = (F.col("c_lab") > 0) & (F.abs(F.col("c_good") / F.greatest("c_lab", F.lit(1)) - p) > z * F.sqrt(p * (1 - p) / F.greatest("c_lab", F.lit(1))))
    merged = kids.join(whole.filter(F.col("kids") > fan_out), ["host", "prefix"]).filter(F.col("child").isNotNull() & ~differs).select("host", "prefix", "child", F.lit(True).alias("merge"))
    out = kept.join(merged, ["host", "prefix", "child"], "left")
    new = F.when(F.col("merge"), F.concat(prefix, F.array(F.lit("*")), F.slice("segs", level + 2, 1 << 30))).otherwise(F.col("segs"))
    return out.select("host", "raw", new.alias("segs"), "n", "labelled", "good")


def _deepest(nodes: DataFrame, fan_out: int) -> int:
    """How many levels can hold siblings to merge: below, no host has more than ``fan_out`` paths, so no prefix has more children."""
    per = nodes.groupBy("host", F.size("segs").alias("depth")).agg(F.count(F.lit(1)).alias("paths"))
    down = Window.partitionBy("host").orderBy(F.desc("depth"))
    return per.withColumn("reach", F.sum("paths").over(down)).filter(F.col("reach") > fan_out).agg(F.max("depth")).first()[0] or 0


def template_purity(urls: DataFrame, fan_out: int = 16, z: float = 2.0, strength: float = 10.0) -> DataFrame:
    """urls(host, raw, good: 1, 0 or null) → host, raw, template, purity. Every level is merged on which a host has more than ``fan_out`` paths."""
    nodes = urls.groupBy("host", "raw").agg(F.count(F.lit(1)).alias("n"), F.count("good").alias("labelled"), F.coalesce(F.sum("good"), F.lit(0)).alias("good"))
    nodes = nodes.select("host", "raw", F.split("raw", "/").alias("segs"), "n", "labelled", "good")
    nodes = stored(nodes, "url-tree")
    for level in range(_deepest(nodes, fan_out)):
        nodes = stored(_merge_level(nodes, level, fan_out, z), "url-tree")
    nodes = nodes.withColumn("template", F.concat(F.lit("/"), F.concat_ws("/", "segs")))
    mine = nodes.groupBy("host", "template").agg(F.sum("labelled").alias("m_lab"), F.sum("good").alias("m_good"))
    anywhere = mine.groupBy("template").agg(F.sum("m_lab").alias("a_lab"), F.sum("m_good").alias("a_good"))
    prior = nodes.agg(((F.coalesce(F.sum("good"), F.lit(0)) + 1.0) / (F.coalesce(F.sum("labelled"), F.lit(0)) + 2.0)).alias("prior")).first()[0]
    wide = (F.col("a_good") + strength * prior) / (F.col("a_lab") + strength)
    rated = mine.join(anywhere, "template").select("host", "template", ((F.col("m_good") + strength * wide) / (F.col("m_lab") + strength)).alias("purity"))
    return nodes.select("host", "raw", "template").join(rated, ["host", "template"])


def judge_urls(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules=RULES, labels: DataFrame | None = None, least_purity: float = 0.5, **tree) -> DataFrame:
    """id, host, path, rule, verdict, template, purity for every row. labels(id, good), unique ids, replaces the rules as labels."""
    rows = pages.select(F.col(id_col).alias("id"), host_of(url_col).alias("host"), path_of(url_col).alias("path"))
    rule, verdict = rule_columns(rules)
    rows = rows.select("*", rule.alias("rule"), verdict.alias("by_rule"), F.concat_ws("/", segments("path")).alias("raw"))
    if labels is None:
        rows = rows.withColumn("good", F.when(F.col("by_rule") == "allow", 1).when(F.col("by_rule") == "block", 0))
    else:
        given = labels.select(F.col("id").alias("l_id"), F.col("good").cast("int").alias("good"))
        rows = rows.join(given, rows["id"] == F.col("l_id"), "left").drop("l_id")
    rows = stored(rows, "url-rows")
    rated = stored(template_purity(rows, **tree).select(F.col("host").alias("t_host"), F.col("raw").alias("t_raw"), "template", "purity"), "url-templates")
    out = rows.join(rated, (rows["host"] == F.col("t_host")) & (rows["raw"] == F.col("t_raw")), "left")
    return out.select("id", "host", "path", "rule", F.coalesce("by_rule", F.when(F.col("purity") < least_purity, "block").otherwise("allow")).alias("verdict"), "template", "purity")
