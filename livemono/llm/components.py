"""Connected components of a table of links."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livemono.llm.common import lean, stored

#: Links that one task contracts in memory.
LOCAL = 1_000_000
ROUNDS = 60


def local_roots(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids of the links and the least id each reaches: hooking on the lower root, and pointer jumping."""
    ids, ends = np.unique(np.concatenate((a, b)), return_inverse=True)
    u, v = ends[: len(a)], ends[len(a) :]
    root = np.arange(len(ids))
    while True:
        x, y = root[u], root[v]
        if np.array_equal(x, y):
            return ids, ids[root]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while not np.array_equal(up := root[root], root):
            root = up


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [(b.column("a").to_numpy(), b.column("b").to_numpy()) for b in batches if len(b)]
    if held:
        ids, root = local_roots(*(np.concatenate(x) for x in zip(*held, strict=True)))
        yield pa.RecordBatch.from_pydict({"id": pa.array(ids), "component": pa.array(root)})


def components(links: DataFrame) -> DataFrame:
    """links (a, b) → id, component: the least id that links reach, for every id in a link.

    Tasks of at most LOCAL links contract theirs to stars in memory. Where one task held all,
    that is the answer. Otherwise stars meet in rounds: every neighbour above its vertex hangs on
    the vertex's least neighbour, then every vertex on its least lower neighbour, until all hang
    on the least of their component. A round is two aggregations that combine before the
    shuffle and two joins that Spark can split where a vertex is hot; each is written to the
    shared folder, so a lost executor costs one round.
    """
    links = stored(links.filter("a <> b").select("a", "b"), "links")
    parts = max(1, -(-links.count() // LOCAL))
    stars = stored(links.coalesce(parts).mapInArrow(lean(_contract), "id long, component long"), "stars")
    return stars if parts == 1 else _meet(stars)


def _meet(stars: DataFrame) -> DataFrame:
    edges = stored(stars.filter("id <> component").select(F.col("id").alias("u"), F.col("component").alias("v")).distinct(), "rounds")
    last = None
    for _ in range(ROUNDS):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.unionByName(least.filter("m < u").select("u", F.col("m").alias("v"))).filter("u > v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").filter("v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = stored(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "rounds")
        now = tuple(edges.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0))).first())
        if now == last:
            return edges.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(edges.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
        last = now
    raise RuntimeError("links have not settled")
