"""Line dedup by site-relative frequency.

Lines are cut at \\n. Per host, the number of pages that hold a line is divided by the host's
page total; lines above `ratio` that are on at least `least_pages` pages are boilerplate and go
from every page of that host. Lines of white space only are never boilerplate and stay.

Only built-in expressions are used. A line travels as 96 bits of hash, once per page, with a
count per task combined before the shuffle, so a host with a third of all pages or a line on
every page costs no task more than its distinct lines. The boilerplate of a host has at most
(mean lines per page) / ratio lines, whatever its pages; the list is broadcast after a check of
its size, and joined by shuffle (with Spark's skew split) beyond that.

Defined results: null text gives an empty text and no lines; a null host is a host of its own;
repeated rows, those without doc_id too, count as pages each; an empty table gives an empty result; other columns are kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.llm.common import stored, table, text_of

RATIO, LEAST_PAGES = 0.05, 5
BROADCAST_HOSTS, BROADCAST_LINES = 20_000, 400_000


def _key(line: Column) -> Column:
    return F.struct(F.xxhash64(line).alias("h"), F.crc32(line.cast("binary")).alias("c"))


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def host_of(url: Column) -> Column:
    """Host of a URL in lower case; null where there is none."""
    host = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1))
    return F.when(host != "", host)


def boilerplate(docs: DataFrame, host: str = "source", ratio: float = RATIO, least_pages: int = LEAST_PAGES) -> DataFrame:
    """host, bad (array of line keys): the lines whose share of the host's pages exceeds ratio."""
    pages = docs.groupBy(F.col(host).alias("host")).agg(F.count(F.lit(1)).alias("pages"))
    solid = F.filter(_lines(text_of(docs)), lambda x: F.trim(F.translate(x, "\t\n\r\x0b\x0c", "     ")) != "")
    held = docs.select(F.col(host).alias("host"), F.explode(F.array_distinct(F.transform(solid, _key))).alias("k"))
    counts = held.groupBy("host", "k.h", "k.c").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least_pages)
    return (
        counts.alias("a")
        .join(pages.alias("b"), F.col("a.host").eqNullSafe(F.col("b.host")))
        .filter(F.col("n") > F.lit(ratio) * F.col("pages"))
        .groupBy("a.host")
        .agg(F.collect_list(F.struct("h", "c")).alias("bad"))
    )


def drop_boilerplate_lines(docs: DataFrame, host: str = "source", ratio: float = RATIO, least_pages: int = LEAST_PAGES) -> DataFrame:
    """docs with `text` cleaned, and n_lines, n_dropped. Every row stays."""
    bad = stored(boilerplate(docs, host, ratio, least_pages), "boilerplate")
    size = bad.agg(F.count(F.lit(1)).alias("hosts"), F.sum(F.size("bad")).alias("lines")).first()
    if size.hosts <= BROADCAST_HOSTS and (size.lines or 0) <= BROADCAST_LINES:
        bad = F.broadcast(bad)
    joined = docs.alias("d").join(bad.select(F.col("host").alias("__lm_host"), F.col("bad").alias("__lm_bad")).alias("b"), F.col(f"d.{host}").eqNullSafe(F.col("b.__lm_host")), "left")
    lines = _lines(text_of(docs))
    kept = F.filter(lines, lambda x: ~F.array_contains(F.col("__lm_bad"), _key(x)))
    known = F.size(F.coalesce(F.col("__lm_bad"), F.array())) > 0
    out = joined.withColumn("__lm_kept", F.when(known, kept).otherwise(lines))
    return (
        out.withColumn("n_lines", F.size(lines).cast("long"))
        .withColumn("n_dropped", (F.col("n_lines") - F.size("__lm_kept")).cast("long"))
        .withColumn("text", F.when(F.col("n_dropped") > 0, F.array_join("__lm_kept", "\n")).otherwise(text_of(docs)))
        .drop("__lm_bad", "__lm_host", "__lm_kept")
    )


def op10_site_relative_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document (its source is its host): lines, lines dropped, and what is left."""
    out = drop_boilerplate_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


SQL = f"""
WITH l AS (SELECT doc_id, source, coalesce(text, '') AS t, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
p AS (SELECT source, count(*) AS pages FROM l GROUP BY source),
k AS (SELECT source, unnest(list_distinct(ls)) AS line FROM l),
b AS (SELECT k.source, k.line FROM k JOIN p ON k.source IS NOT DISTINCT FROM p.source
  WHERE regexp_matches(line, '[^ \\t\\n\\r\\x0b\\x0c]') GROUP BY k.source, k.line
  HAVING count(*) >= {LEAST_PAGES} AND count(*) > {RATIO} * any_value(p.pages)),
h AS (SELECT source, list(line) AS bad FROM b GROUP BY source),
j AS (SELECT l.doc_id, l.ls, list_filter(l.ls, lambda x: NOT list_contains(coalesce(h.bad, []), x)) AS kept
  FROM l LEFT JOIN h ON l.source IS NOT DISTINCT FROM h.source)
SELECT doc_id, len(ls)::BIGINT AS n_lines, (len(ls) - len(kept))::BIGINT AS n_dropped,
  sha256(array_to_string(kept, chr(10))) AS kept_sha256 FROM j
"""
