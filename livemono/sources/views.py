"""Edge-event views of the given tables: seq, src, dst, weight, ts.

`seq` is the total order of a view's events, dense from 1.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from livemono.functions.ids import text_vertex, vertex
from livemono.plans.lineage import numbered, once

COLUMNS = ("seq", "src", "dst", "weight", "ts")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _activity(spark, d):
    e = table(spark, d, "events")
    k = F.get_json_object("props", "$.k").cast("long")
    return e.select("event_id", "ts", vertex(F.col("user_id"), "user").alias("src"), vertex(k, "resource").alias("dst"), (F.ceil("value") + 1).cast("long").alias("weight")).filter("src is not null and dst is not null"), ("ts", "event_id")


LINE_ORDER = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


def _purchase(spark, d):
    j = table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    order = ("o_orderdate", "o_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    return j.select(*order, F.col("o_orderdate").alias("ts"), vertex(F.col("o_custkey"), "customer").alias("src"), vertex(F.col("l_partkey"), "part").alias("dst"), F.col("l_quantity").cast("long").alias("weight")), order


def _supply(spark, d):
    line = table(spark, d, "lineitem")
    return line.select(*LINE_ORDER, F.col("l_shipdate").alias("ts"), vertex(F.col("l_suppkey"), "supplier").alias("src"), vertex(F.col("l_partkey"), "part").alias("dst"), F.col("l_quantity").cast("long").alias("weight")), LINE_ORDER


def _basket(least):
    def view(spark, d):
        line = table(spark, d, "lineitem").filter(F.col("l_quantity") >= least)
        return line.select(*LINE_ORDER, F.col("l_shipdate").alias("ts"), vertex(F.col("l_orderkey"), "order").alias("src"), vertex(F.col("l_partkey"), "part").alias("dst"), (F.lit(1) + F.col("l_linenumber")).cast("long").alias("weight")), LINE_ORDER

    return view


def _session(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(spark, d, "events").select("event_id", "ts", F.lag("event_id").over(w).alias("src"))
    return e.filter("src is not null").select("event_id", "ts", "src", F.col("event_id").alias("dst"), F.lit(1).cast("long").alias("weight")), ("ts", "event_id")


def _trade(spark, d):
    j = table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    j = j.join(table(spark, d, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey")).join(table(spark, d, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    order = ("o_orderdate", "o_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    return j.select(*order, F.col("o_orderdate").alias("ts"), F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst"), F.col("l_quantity").cast("long").alias("weight")), order


HREF = 'href="([^"]*)"'


def html_links(spark, d):
    found = F.posexplode(F.regexp_extract_all("html", F.lit(HREF), F.lit(1)))
    return table(spark, d, "pages").select("page_id", found.alias("position", "href"))


def _links(spark, d):
    return html_links(spark, d).select("page_id", "position", F.lit(None).cast("timestamp").alias("ts"), vertex(F.col("page_id"), "page").alias("src"), text_vertex(F.col("href"), "href").alias("dst"), F.lit(1).cast("long").alias("weight")), ("page_id", "position")


def _shared_lines(spark, d):
    lines = table(spark, d, "documents").select("doc_id", F.posexplode(F.split("text", "\n", -1)).alias("n", "line")).filter(F.length("line") >= 20)
    return lines.select("doc_id", "n", F.lit(None).cast("timestamp").alias("ts"), vertex(F.col("doc_id"), "document").alias("src"), text_vertex(F.col("line"), "line").alias("dst"), F.lit(1).cast("long").alias("weight")), ("doc_id", "n")


def _talk(spark, d):
    c = table(spark, d, "conversations")
    return c.select("conv_id", "turn", F.lit(None).cast("timestamp").alias("ts"), vertex(F.col("conv_id"), "conversation").alias("src"), text_vertex(F.col("text"), "utterance").alias("dst"), F.lit(1).cast("long").alias("weight")), ("conv_id", "turn")


VIEWS = {
    "activity": _activity,
    "purchase": _purchase,
    "supply": _supply,
    "basket": _basket(50),
    "basket2": _basket(49),
    "session": _session,
    "trade": _trade,
    "links": _links,
    "shared_lines": _shared_lines,
    "talk": _talk,
}


def load_view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The events of a view, written once per application."""

    def make() -> DataFrame:
        rows, order = VIEWS[name](spark, sf_dir)
        return numbered(rows, *order).select("seq", "src", "dst", "weight", "ts")

    return once(spark, (sf_dir, name), make)


def together(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst: parts on neighbouring lines of one order, a row for each such pair of lines, read from lineitem every time."""
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", vertex(F.col("l_partkey"), "part").alias("part"))
    after = line.select("l_orderkey", (F.col("l_linenumber") - 1).alias("l_linenumber"), F.col("part").alias("dst"))
    return line.withColumnRenamed("part", "src").join(after, ["l_orderkey", "l_linenumber"]).select("src", "dst")


# ---- R-MAT --------------------------------------------------------------------------------

# The generator's quadrant shares 0.57, 0.19, 0.19, 0.05 as thresholds of 16 bits.
QUADRANTS = (37356, 49808, 62260)


def rmat(spark: SparkSession, scale: int, factor: int = 16, seed: int = 42) -> DataFrame:
    """factor * 2**scale events over at most 2**scale vertices; a pure function of each event's number, no shuffle."""
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for level in range(scale):
        digest = F.md5(F.concat_ws(":", F.lit(seed), F.col("id"), F.lit(level // 8)).cast("binary"))
        part = F.conv(F.substring(digest, 4 * (level % 8) + 1, 4), 16, 10).cast("int")
        bit = 1 << level
        src = src + F.when(part >= QUADRANTS[1], bit).otherwise(0)
        dst = dst + F.when(((part >= QUADRANTS[0]) & (part < QUADRANTS[1])) | (part >= QUADRANTS[2]), bit).otherwise(0)
    weight = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit("w"), F.lit(seed), F.col("id")).cast("binary")), 1, 4), 16, 10).cast("long") % 255 + 1
    return spark.range(factor << scale).select((F.col("id") + 1).alias("seq"), src.alias("src"), dst.alias("dst"), weight.alias("weight"), F.lit(None).cast("timestamp").alias("ts"))
