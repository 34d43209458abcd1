"""Construction without a query: the topology alone."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livemono.operators.graph import oriented
from livemono.plans.lineage import written


def construct_only(events: DataFrame, batches: int = 1, directed: bool = False) -> DataFrame:
    """Edge rows of all events, appended batch by batch."""
    last = events.agg(F.max("seq")).first()[0] or 0
    cut = lambda i: events.filter((F.col("seq") > last * i // batches) & (F.col("seq") <= last * (i + 1) // batches))
    return reduce(DataFrame.unionByName, [written(oriented(cut(i), directed), "edges") for i in range(batches)])
