"""Monotone rules: what an algorithm keeps at a vertex and how it moves along an edge.

A rule's value only ever moves one way, towards a bound, and its merge does not care for order
or repetition; so any order of events, and any mix of events and propagation, ends in one state.
All parts are Column expressions; no Python runs per row.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from livemono.functions.ids import md5_long


@dataclass(frozen=True)
class MonotoneRule:
    """name: the state's column. seed: value of a vertex when it is first seen (None: only sources have one).
    along(value, weight, seq): what a neighbour gets. merge: aggregate. better(new, old): strict order.
    holds(offered, own): an offer that the own value may rest on. strict: a value is always worse than what it
    rests on, so that a vertex with another support keeps its value when an edge goes."""

    name: str
    dtype: str
    along: Callable[[Column, Column, Column], Column]
    merge: Callable[[Column], Column]
    better: Callable[[Column, Column], Column]
    joined: Callable[[Column, Column], Column]
    seed: Callable[[Column], Column] | None = None
    start: int = 1
    holds: Callable[[Column, Column], Column] = lambda offered, own: offered == own
    strict: bool = False

    def validate(self) -> MonotoneRule:
        if self.dtype not in ("bigint", "array<bigint>"):
            raise ValueError(f"{self.name}: the state must be bigint or array<bigint>, not {self.dtype}")
        return self


def _least(name: str, along, seed=None, start: int = 1, strict: bool = False) -> MonotoneRule:
    return MonotoneRule(name, "bigint", along, F.min, lambda new, old: new < old, lambda a, b: F.least(a, b), seed, start, strict=strict).validate()


def bfs(base: int = 1) -> MonotoneRule:
    """Level: base at the source, one more per hop, least wins."""
    return _least("level", lambda x, w, q: x + 1, start=base, strict=True)


def sssp(base: int = 1) -> MonotoneRule:
    """Cost: base at the source, plus weights on the way, least wins. Weights are positive."""
    return _least("cost", lambda x, w, q: x + w, start=base, strict=True)


def components(label: str = "min_id") -> MonotoneRule:
    """Label: every vertex its own at first; the least id, or the greatest hash, wins."""
    if label == "min_id":
        return _least("label", lambda x, w, q: x, seed=lambda v: v)
    return MonotoneRule("label", "bigint", lambda x, w, q: x, F.max, lambda new, old: new > old, lambda a, b: F.greatest(a, b), lambda v: md5_long(v.cast("string"))).validate()


def first_connection() -> MonotoneRule:
    """The event at which a vertex is first reached: along a path the latest event counts, over paths the least."""
    return _least("seq", lambda x, w, q: F.greatest(x, q), start=0)


def reach_mask(name: str = "mask") -> MonotoneRule:
    """Bits of the sources that reach a vertex (up to 63); sets only grow."""
    return MonotoneRule(name, "bigint", lambda x, w, q: x, F.bit_or, lambda new, old: new.bitwiseOR(old) != old, lambda a, b: F.coalesce(a, F.lit(0)).bitwiseOR(F.coalesce(b, F.lit(0))), holds=lambda offered, own: offered.bitwiseAND(own) != 0).validate()
