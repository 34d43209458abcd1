"""Vertex ids that Spark and SQL engines compute alike: key * 16 + kind, texts by 14 hex digits of md5."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

KINDS = {"customer": 1, "part": 2, "supplier": 3, "order": 4, "user": 5, "resource": 6, "page": 7, "href": 8, "document": 9, "line": 10, "conversation": 11, "utterance": 12}


def md5_long(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 14), 16, 10).cast("long")


def vertex(key: Column, kind: str) -> Column:
    return key.cast("long") * 16 + KINDS[kind]


def text_vertex(text: Column, kind: str) -> Column:
    return vertex(md5_long(text), kind)


def owner(v: Column, ranks: int) -> Column:
    """The rank that owns a vertex, the same in any engine."""
    return F.pmod(md5_long(v.cast("string")), F.lit(ranks))
