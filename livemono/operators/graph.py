"""LiveGraph: rules kept up to date while edge events arrive in batches, deletes among them.

A batch's events are one append to the edges (both orientations where the graph is undirected,
in the same batch, so no edge is used at one end before it exists at the other). Only the new
edges seed the propagation: what their ends know crosses them once, both ways, and what improves
goes on over all edges. Every round writes the rows that changed, nothing else.

Layout. Edges are written parts of growing levels: FANOUT parts of one level are merged into one of
the next, hashed and sorted by source (a bucketed table where `buckets` is given, so that a join with
a frontier too large to broadcast shuffles the frontier, not the edges). The state is a base and
parts of changed rows, folded into it when they are many. All of it is written tables, which never
change: a reader keeps what it holds while ingest goes on, and a cut is such a table.

Deletes. An event with op `del` takes away all earlier events of its pair (of either direction where
the graph is undirected), or of its vertex where dst is null; a later add brings a pair back. What
counts is the state after a batch, so a batch is its net effect: first what it takes from the
graph before it, then what its adds leave. Tombstones hide taken edges until parts are merged.
A value that rested on a taken edge is lost; so is, in turn, what rested on lost values, unless (for
strict rules) another support remains. Lost vertices start again from their seed and hear their
neighbours; nobody else is touched.

Cuts. `cut(at)` asks for the global state after event `at`. While the batch that passes it runs, the
state has two versions: events up to it improve both, later ones only the new; a message of the
old version does not cross a later edge. When the batch is quiet, the old version is the cut.
"""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import asdict, dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from livemono.operators import fixpoint
from livemono.operators.fixpoint import RunLog
from livemono.operators.rules import MonotoneRule
from livemono.plans.lineage import bucketed, shared_path, written, written_at, written_counting

EDGE = "src long, dst long, weight long, seq long"
#: Parts of a level of edges, and of changed rows, before they are merged.
FANOUT = 8


def oriented(events: DataFrame, directed: bool = False, *more: str) -> DataFrame:
    """Edge rows (src, dst, weight, seq) of events, both ways where undirected. Null ends are refused here."""
    one = events.filter("src is not null and dst is not null").select("src", "dst", F.coalesce("weight", F.lit(1)).cast("long").alias("weight"), F.col("seq").cast("long").alias("seq"), *more)
    return one if directed else one.unionByName(one.filter("src <> dst").select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight", "seq", *more))


def lightest(edges: DataFrame) -> DataFrame:
    """One row per pair: least weight, least seq (for rules of one value; weighted histories need every row)."""
    return edges.groupBy("src", "dst").agg(F.min("weight").alias("weight"), F.min("seq").alias("seq"))


@dataclass(frozen=True)
class Source:
    rule: str
    vertex: int
    value: int
    at_seq: int = 0


@dataclass(frozen=True)
class Part:
    """Written edges: where they lie, rows, level, and the table's name if bucketed."""

    path: str
    rows: int
    level: int = 0
    table: str = ""


class LiveGraph:
    def __init__(self, spark: SparkSession, directed: bool = False, hops: int = 1, buckets: int = 0, fanout: int = FANOUT):
        self.spark, self.directed, self.hops, self.buckets, self.fanout = spark, directed, hops, buckets, fanout
        self.rules: list[MonotoneRule] = []
        self.sources: list[Source] = []
        self.declared: list[Source] = []
        self.parts: list[Part] = []
        self.gone: list[str] = []
        self.base: list[str] = []
        self.changed: list[str] = []
        self.log = RunLog()
        self.events = self.known = self.moved = 0
        self.last_seq = 0
        self.asked: dict[int, int] = {}
        self.cuts: dict[int, str] = {}
        self.triggers: list[tuple] = []
        self.fired: list[str] = []

    # ---- declarations ---------------------------------------------------------------------

    def register(self, *rules: MonotoneRule) -> LiveGraph:
        if self.base:
            raise ValueError("rules are registered before the first event; a new graph can ingest this one's edges")
        self.rules += rules
        return self

    def init(self, rule: str, vertex: int, value: int | None = None, at_seq: int = 0) -> LiveGraph:
        """Declare a source, before or while events arrive; from at_seq on it counts."""
        own = next(r for r in self.rules if r.name == rule)
        self.sources.append(Source(rule, vertex, own.start if value is None else value, at_seq))
        if self.base and at_seq <= self.last_seq:
            self._apply(None, self.log)
        return self

    def on(self, trigger, rule: str, action: Callable[[DataFrame], None] | None = None) -> LiveGraph:
        """Register a timeline.Trigger on a rule's value: once a vertex meets it, a row (trigger, v, value, seq: the last event of
        the batch) is fired, once ever; action gets each batch's rows."""
        self.triggers.append((trigger.validate(), rule, action))
        return self

    def cut(self, at: int | None = None) -> int:
        """Ask for the state after event `at` (default: all events so far). → the cut's number, for `read`."""
        n = len(self.asked)
        at = self.last_seq if at is None else at
        if at < self.last_seq:
            raise ValueError(f"event {at} is past; histories answer for it")
        self.asked[n] = at
        if at == self.last_seq and self.base:
            self.cuts[n] = self._path(self.state(), "cut")
        return n

    # ---- reading --------------------------------------------------------------------------

    @property
    def names(self) -> list[str]:
        return [r.name for r in self.rules]

    def _rows(self, paths: list[str], which: str = "true", names: list[str] | None = None) -> DataFrame:
        """v and values of written rows; which: a condition on _new, which only rows of a batch's ends have."""
        schema = T.StructType([T.StructField("v", T.LongType()), *[T.StructField(n, T.LongType()) for n in names or self.names], T.StructField("_new", T.BooleanType())])
        rows = self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        return (rows if which == "true" else rows.filter(which)).drop("_new")

    def _state_parts(self, only: Callable[[DataFrame], DataFrame] = lambda df: df) -> tuple[DataFrame, list[DataFrame]]:
        """Base and changed rows. A batch's ends are one table: its new vertices belong to the base, the others are changed rows."""
        return only(self._rows(self.base, "coalesce(_new, true)")), [only(self._rows(self.changed, "not coalesce(_new, false)"))] if self.changed else []

    def whole(self) -> DataFrame:
        """v and all values of every known vertex."""
        return fixpoint.overlay(*self._state_parts(), self.rules)

    def state(self, *names: str) -> DataFrame:
        """v and the values of the named rules (all without names); vertices without any value are absent."""
        names = names or tuple(self.names)
        some = reduce(Column.__or__, [F.col(n).isNotNull() for n in names])
        return self.whole().filter(some).select("v", *names)

    def read(self, cut: int | None = None) -> DataFrame:
        """The last state that is complete, or a cut's; what is returned stays as it is while ingest goes on."""
        if cut is None:
            return self.state()
        if cut not in self.cuts:
            raise ValueError(f"cut {cut} waits for event {self.asked[cut]}; {self.last_seq} came so far")
        some = reduce(Column.__or__, [F.col(n).isNotNull() for n in self.names])
        return self._rows([self.cuts[cut]]).filter(some)

    def lookup(self, vertices: list[int], *names: str) -> DataFrame:
        """Local state of a few vertices: the filter reaches the scans, whose parts are sorted by vertex where they were folded."""
        names = names or tuple(self.names)
        some = reduce(Column.__or__, [F.col(n).isNotNull() for n in names])
        return fixpoint.overlay(*self._state_parts(lambda df: df.filter(F.col("v").isin(vertices))), self.rules).filter(some).select("v", *names)

    def fired_rows(self) -> DataFrame:
        schema = "`trigger` string, v long, value long, seq long"
        return self.spark.read.schema(schema).parquet(*self.fired) if self.fired else self.spark.createDataFrame([], schema)

    def _left(self, df: DataFrame) -> DataFrame:
        """Edge rows without those that a tombstone takes away; tombstones of early deletes do not touch later events."""
        if not self.gone:
            return df
        gone = self.spark.read.schema("src long, dst long, upto long").parquet(*self.gone).groupBy("src", "dst").agg(F.max("upto").alias("upto"))
        return df.alias("e").join(gone.alias("g"), (F.col("e.src") == F.col("g.src")) & (F.col("e.dst") == F.col("g.dst")) & (F.col("e.seq") < F.col("g.upto")), "left_anti").select("e.*")

    def edge_tables(self) -> list[DataFrame]:
        """The edges, bucketed tables apart from the rest, which are one."""
        names = ("src", "dst", "weight", "seq")
        plain = [p.path for p in self.parts if not p.table]
        rest = [self.spark.read.schema(EDGE).parquet(*plain)] if plain else []
        return [self._left(x.select(*names)) for x in [self.spark.table(p.table) for p in self.parts if p.table] + rest]

    @property
    def edges(self) -> DataFrame:
        return reduce(DataFrame.unionByName, self.edge_tables()) if self.parts else self.spark.createDataFrame([], EDGE)

    # ---- writing --------------------------------------------------------------------------

    def _path(self, df: DataFrame, label: str) -> str:
        path = shared_path(self.spark, label)
        df.write.parquet(path)
        return path

    def _append(self, df: DataFrame) -> tuple[DataFrame, int]:
        """Write a part of edges; its rows and their greatest event come from the same job."""
        path = shared_path(self.spark, "edges")
        out, n = written_counting(df, "edges", path=path, greatest="seq", rows=F.lit(1))
        if n["rows"]:
            self.parts.append(Part(path, n["rows"]))
        return out, n

    def _compact(self) -> None:
        """Merge a level's parts when there are FANOUT of them, all parts when tombstones are many; parallel edges become one."""
        if len(self.gone) > self.fanout:
            self._merge(self.parts, max((p.level for p in self.parts), default=0) + 1)
            self.gone = []
        level = 0
        while len(mine := [p for p in self.parts if p.level == level]) >= self.fanout:
            self._merge(mine, level + 1)
            level += 1

    def _merge(self, mine: list[Part], level: int) -> None:
        rows = lightest(self._left(reduce(DataFrame.unionByName, [self.spark.table(p.table) if p.table else self.spark.read.schema(EDGE).parquet(p.path) for p in mine])))
        path, name = shared_path(self.spark, "level"), ""
        if self.buckets:
            name = bucketed(rows, "edges", self.buckets)
            count = self.spark.table(name).count()
        else:
            _, n = written_counting(rows.repartition("src").sortWithinPartitions("src"), "level", path=path, rows=F.lit(1))
            count = n["rows"]
        self.parts = [p for p in self.parts if p not in mine] + ([Part(path, count, level, name)] if count else [])

    def _fold(self) -> None:
        """Fold changed rows into the base when they are many."""
        if len(self.changed) > 4 * self.fanout or self.moved > self.known:
            self._rebase(self.whole())

    def _rebase(self, rows: DataFrame) -> None:
        self.base, self.changed, self.moved = [self._path(rows.repartition("v").sortWithinPartitions("v"), "base")], [], 0

    def _pending(self, rules: list[MonotoneRule], last: int, cuts: dict[int, int]) -> DataFrame | None:
        due = [s for s in self.sources if s.at_seq <= last]
        self.sources = [s for s in self.sources if s.at_seq > last]
        self.declared += due
        if not due:
            return None
        counts = lambda s, r: r.name.split("@")[0] == s.rule and ("@" not in r.name or s.at_seq <= cuts[int(r.name.split("@")[1])])
        rows = [(s.vertex, *[s.value if counts(s, r) else None for r in rules]) for s in due]
        schema = T.StructType([T.StructField("v", T.LongType()), *[T.StructField(r.name, T.LongType()) for r in rules]])
        return fixpoint.combine(self.spark.createDataFrame(rows, schema), rules)

    def ingest(self, events: DataFrame) -> RunLog:
        """Append a batch of events (seq, src, dst, weight; op `add` or `del`, add without) and bring every rule up to date.

        A vertex without an edge is an event with a null dst; a lighter weight is one more event of its pair. An
        empty batch changes nothing. Batches come in the order of their events; one that is late counts when it comes."""
        log = RunLog()
        if "op" not in events.columns:
            self._apply(events, log)
        else:
            plain = F.coalesce(F.col("op"), F.lit("add"))
            rows, n = written_counting(events.select("seq", "src", "dst", "weight", plain.alias("op")), "events", dels=F.col("op") == "del", lone=F.col("dst").isNull(), vertices=(F.col("op") == "del") & F.col("dst").isNull())
            waiting = sorted({c for c in self.asked.values() if c > self.last_seq})
            if n["dels"] and waiting:
                # deletes end what a version may rest on, so the batch is cut where a cut is asked for
                edge = [self.last_seq, *waiting, None]
                for lo, hi in zip(edge[:-1], edge[1:], strict=True):
                    self._mixed(rows.filter(F.col("seq") > lo) if hi is None else rows.filter((F.col("seq") > lo) & (F.col("seq") <= hi)), n["vertices"], log)
                    if hi is not None and rows.filter(F.col("seq") > hi).limit(1).count():
                        self._publish(hi)
            elif n["dels"] or n["lone"]:
                self._mixed(rows, n["vertices"], log)
            else:
                self._apply(rows, log)
        self.log.rows += log.rows
        return log

    def _publish(self, upto: int) -> None:
        for n, at in self.asked.items():
            if n not in self.cuts and at <= upto:
                self.cuts[n] = self._path(self.whole(), "cut")

    def _mixed(self, rows: DataFrame, vertices: int, log: RunLog) -> None:
        """A batch with deletes, or with vertices alone, as its net effect."""
        both = lambda df: df if self.directed else df.unionByName(df.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "upto"))
        dels = rows.filter("op = 'del'")
        pairs = both(dels.filter("dst is not null").select("src", "dst", F.col("seq").alias("upto")))
        if vertices:  # a vertex takes its edges along, those of this batch too
            lone = written(dels.filter("dst is null").groupBy(F.col("src").alias("v")).agg(F.max("seq").alias("upto")), "lone")
            touching = self.edges.select("src", "dst").unionByName(rows.filter("op <> 'del' and dst is not null").select("src", "dst"))
            for end in ("src", "dst"):
                pairs = pairs.unionByName(both(touching.join(lone.withColumnRenamed("v", end), end).select("src", "dst", "upto")))
        gone = written(pairs.groupBy("src", "dst").agg(F.max("upto").alias("upto")), "gone")
        if self.parts:
            self._remove(gone, log)
        adds = rows.filter("op <> 'del'")
        left = adds.alias("e").join(gone.alias("g"), (F.col("e.src") == F.col("g.src")) & (F.col("e.dst") == F.col("g.dst")) & (F.col("e.seq") < F.col("g.upto")), "left_anti")
        self._apply(left.select("seq", "src", "dst", "weight"), log, rows)

    def _seeds(self, rows: DataFrame) -> DataFrame:
        """rows (v, ...) with what a vertex holds by itself, in columns _own_rule."""
        names = self.names
        schema = T.StructType([T.StructField("v", T.LongType()), *[T.StructField(n, T.LongType()) for n in names]])
        mine = fixpoint.combine(self.spark.createDataFrame([(x.vertex, *[x.value if x.rule == n else None for n in names]) for x in self.declared], schema), self.rules)
        out = rows.join(mine.select("v", *[F.col(n).alias(f"_own_{n}") for n in names]), "v", "left")
        for r in self.rules:
            if r.seed:
                out = out.withColumn(f"_own_{r.name}", F.coalesce(f"_own_{r.name}", r.seed(F.col("v")).cast("long")))
        return out

    def _remove(self, gone: DataFrame, log: RunLog) -> None:
        """Take pairs' earlier events away and make good what rested on them. gone: src, dst, upto."""
        old = self.edges.alias("e").join(gone.alias("g"), (F.col("e.src") == F.col("g.src")) & (F.col("e.dst") == F.col("g.dst")) & (F.col("e.seq") < F.col("g.upto")), "left_semi").select("e.*")
        taken, n = written_counting(old, "taken", rows=F.lit(1))
        if not n["rows"]:
            return
        self.gone.append(written_at(gone))
        state = written(self._seeds(self.whole()), "before")
        lost = self._lost(state, self.edges, taken)
        if lost is None:
            return
        names = self.names
        reset = state.join(lost, "v", "left")
        self._rebase(reset.select("v", *[F.when(F.col(f"_lost_{n}"), F.col(f"_own_{n}")).otherwise(F.col(n)).alias(n) for n in names]))
        base = self._state_parts()[0]
        # lost vertices hear their neighbours, then pass on what they got and what they hold by themselves
        heard = fixpoint.messages(base, self.edges.join(lost.select(F.col("v").alias("dst")), "dst", "left_semi"), self.rules)
        rim, sent, n = fixpoint.improvements(heard, base, [], self.rules, "rim")
        log.add("rim", sent, n)
        front = fixpoint.combine(base.join(lost.select("v"), "v", "left_semi").unionByName(rim), self.rules)
        parts = [rim, *fixpoint.settle(base, [rim], front, self.edge_tables(), self.rules, log, "repair", self.hops)]
        self._changes(parts, n)

    def _lost(self, state: DataFrame, edges: DataFrame, taken: DataFrame) -> DataFrame | None:
        """v and _lost_rule of vertices whose value rested on taken edges and has no other support; all rules in one pass.

        state: v, values, _own values."""
        names = self.names
        lost: list[DataFrame] = []
        some = lambda p: reduce(Column.__or__, [F.col(f"{p}{n}") for n in names])
        either = lambda rows, p: rows.groupBy("v").agg(*[F.max(f"{p}{n}").alias(f"{p}{n}") for n in names])
        up = state.select(F.col("v").alias("u"), *[F.col(n).alias(f"_u_{n}") for n in names])
        over = lambda e: e.select(F.col("src").alias("u"), F.col("dst").alias("v"), F.col("weight").alias("_w"), F.col("seq").alias("_q"))

        def resting(pairs: DataFrame, may: dict[str, Column], p: str) -> DataFrame:
            """Targets of pairs (u, v, _w, _q, ...) whose value can rest on what u offers, where `may` holds."""
            both = pairs.join(up, "u").join(state, "v")
            holds = {r.name: r.holds(r.along(F.col(f"_u_{r.name}"), F.col("_w"), F.col("_q")), F.col(r.name)) & may[r.name] for r in self.rules}
            return either(both.select("v", *[F.coalesce(h, F.lit(False)).alias(f"{p}{n}") for n, h in holds.items()]), p)

        loose = {n: ~F.coalesce(F.col(n) == F.col(f"_own_{n}"), F.lit(False)) for n in names}
        suspects = resting(over(taken), loose, "_s_")
        while True:
            gone = either(reduce(DataFrame.unionByName, lost), "_lost_") if lost else None
            if gone is not None:
                suspects = suspects.join(gone, "v", "left").select("v", *[(F.col(f"_s_{n}") & ~F.coalesce(F.col(f"_lost_{n}"), F.lit(False))).alias(f"_s_{n}") for n in names])
            new = suspects.filter(some("_s_"))
            if any(r.strict for r in self.rules):
                new = written(new, "suspects")
                near = over(edges.join(new.select(F.col("v").alias("dst")), "dst", "left_semi"))
                valid = {n: F.lit(True) for n in names}
                if gone is not None:
                    near = near.join(gone.withColumnRenamed("v", "u"), "u", "left")
                    valid = {n: ~F.coalesce(F.col(f"_lost_{n}"), F.lit(False)) for n in names}
                new = new.join(resting(near, valid, "_k_"), "v", "left")
                new = new.select("v", *[(F.col(f"_s_{r.name}") & (~F.coalesce(F.col(f"_k_{r.name}"), F.lit(False)) if r.strict else F.lit(True))).alias(f"_s_{r.name}") for r in self.rules])
            found, n = written_counting(new.filter(some("_s_")).select("v", *[F.col(f"_s_{x}").alias(f"_lost_{x}") for x in names]), "lost", new=F.lit(1))
            if not n["new"]:
                break
            lost.append(found)
            if len(lost) >= fixpoint.FOLD:
                lost = [written(either(reduce(DataFrame.unionByName, lost), "_lost_"), "lost")]
            behind = over(edges).join(found.withColumnRenamed("v", "u"), "u")
            suspects = resting(behind, {n: F.col(f"_lost_{n}") & loose[n] for n in names}, "_s_")
        return written(either(reduce(DataFrame.unionByName, lost), "_lost_"), "lost") if lost else None

    def _changes(self, parts: list[DataFrame], rows: int) -> None:
        """Keep parts of changed rows with the state."""
        self.changed += [written_at(p) for p in parts]
        self.moved += rows

    def _apply(self, events: DataFrame | None, log: RunLog, more: DataFrame | None = None) -> None:
        """Adds: their edges are appended, known values cross them, and what improves goes on. more: rows whose ends and
        places count although their edges may not be there any more. Without events, sources that are due are declared."""
        delta, n = (None, {"rows": 0, "greatest": None}) if events is None else self._append(oriented(events, self.directed))
        last = max(self.last_seq, n["greatest"] or 0)
        if more is not None:
            last = max(last, more.agg(F.max("seq")).first()[0] or 0)
        if events is not None and not n["rows"] and last == self.last_seq:
            return
        cuts = {k: c for k, c in self.asked.items() if k not in self.cuts and self.last_seq <= c < last}
        rules = self.rules + [versioned_rule(r, k, c) for k, c in cuts.items() for r in self.rules]
        given = self._pending(rules, last, cuts)
        self.last_seq = last
        self.events += n["rows"]
        ends = [] if delta is None else [delta.select(F.col("src").alias("v"), "seq"), *([delta.select(F.col("dst").alias("v"), "seq")] if self.directed else [])]
        if more is not None:
            ends += [more.select(F.col(c).alias("v"), "seq") for c in ("src", "dst")]
        if given is not None:
            ends.append(given.select("v", F.lit(0).cast("long").alias("seq")))
        if not ends:
            return
        widen = lambda df: df.select("v", *self.names, *[F.col(r).alias(f"{r}@{k}") for k in cuts for r in self.names])
        base, changed = self._state_parts(widen)
        ends = reduce(DataFrame.unionByName, ends).filter("v is not null").groupBy("v").agg(F.min("seq").alias("since"))
        fresh, moved, accepted = self._seed(ends, delta, given, fixpoint.overlay(base, changed, rules), rules, log)
        names = ["v", *[r.name for r in rules]]
        base = base.unionByName(fresh.filter("_new").select(*names))
        changed.append(fresh.filter("not _new").select(*names))
        parts: list[DataFrame] = []
        if accepted and self.parts:
            parts = fixpoint.settle(base, changed, fresh.filter("_fresh").select(*names), self.edge_tables(), rules, log, "propagate", self.hops)
        for k, c in cuts.items():
            late = fresh.filter(F.col("_new") & (F.col("since") > c)).select("v")
            whole = fixpoint.overlay(base, changed + parts, rules)
            self.cuts[k] = self._path(whole.join(late, "v", "left_anti").select("v", *[F.col(f"{r}@{k}").alias(r) for r in self.names]), "cut")
        if self.triggers:
            self._fire(fixpoint.combine(reduce(DataFrame.unionByName, [x.select("v", *self.names) for x in (fresh, *parts)]), self.rules))
        self.base.append(written_at(fresh))
        self._changes([fresh, *parts], moved + sum(r[3] for r in log.rows[1:]))
        self._compact()
        self._fold()

    def _seed(self, ends: DataFrame, delta: DataFrame | None, given: DataFrame | None, old: DataFrame, rules: list[MonotoneRule], log: RunLog) -> tuple[DataFrame, int, int]:
        """The ends of new edges that are new or improve (v, values, since, _new, _fresh), written; how many were known before, how many improved."""
        seed = {r.name: r.seed(F.col("v")).cast("long") if r.seed else F.lit(None).cast("long") for r in rules}
        known = ends.join(old.withColumn("_old", F.lit(True)), "v", "left")
        known = known.select("v", "since", F.col("_old").isNull().alias("_new"), *[F.when(F.col("_old").isNull(), seed[r.name]).otherwise(F.col(r.name)).alias(r.name) for r in rules])
        sent = [] if delta is None else [fixpoint.messages(known, delta, rules)]
        if given is not None:
            sent.append(given.withColumn("_sent", F.lit(0).cast("long")))
        arrived = fixpoint.combine(reduce(DataFrame.unionByName, sent), rules)
        arrived = arrived.select("v", "_sent", *[F.col(r.name).alias(f"_{r.name}") for r in rules])
        better = {r.name: F.col(f"_{r.name}").isNotNull() & (F.col(r.name).isNull() | r.better(F.col(f"_{r.name}"), F.col(r.name))) for r in rules}
        values = [F.when(better[r.name], r.joined(F.col(r.name), F.col(f"_{r.name}"))).otherwise(F.col(r.name)).alias(r.name) for r in rules]
        some = F.coalesce(reduce(Column.__or__, better.values()), F.lit(False)) if rules else F.lit(False)
        out = known.join(arrived, "v", "left").select("v", *values, "since", "_new", some.alias("_fresh"), F.coalesce("_sent", F.lit(0).cast("long")).alias("_sent"))
        rows, n = written_counting(out, "ends", keep="_new or _fresh", new=F.col("_new"), accepted=F.col("_fresh"), moved=F.col("_fresh") & ~F.col("_new"), messages=F.col("_sent"))
        log.add("seed", n["messages"], n["accepted"])
        self.known += n["new"]
        return rows, n["moved"], n["accepted"]

    def _fire(self, now: DataFrame) -> None:
        """Rows of triggers that changed vertices (now: v, values) meet and have never fired before."""
        for trigger, rule, action in self.triggers:
            met = now.filter(trigger.condition(F.col(rule))).select(F.lit(trigger.name).alias("trigger"), "v", F.col(rule).alias("value"), F.lit(self.last_seq).cast("long").alias("seq"))
            told = self.fired_rows().filter(F.col("trigger") == trigger.name).select("v")
            path = shared_path(self.spark, "fired")
            rows, n = written_counting(met.join(told, "v", "left_anti").select("trigger", "v", "value", "seq"), "fired", path=path, rows=F.lit(1))
            if n["rows"]:
                self.fired.append(path)
                if action:
                    action(rows)

    # ---- what a restart needs -------------------------------------------------------------

    def manifest(self) -> str:
        """Where everything lies and what is pending, as JSON; the tables themselves are on the shared folder."""
        kept = {k: getattr(self, k) for k in ("base", "changed", "fired", "gone", "events", "known", "moved", "last_seq", "asked", "cuts")}
        return json.dumps(kept | {"parts": [asdict(p) for p in self.parts], "sources": [asdict(s) for s in self.sources], "declared": [asdict(s) for s in self.declared]})

    def resume(self, manifest: str) -> LiveGraph:
        for k, x in json.loads(manifest).items():
            if k == "parts":
                x = [Part(**p) for p in x]
            elif k in ("sources", "declared"):
                x = [Source(**y) for y in x]
            elif k in ("asked", "cuts"):
                x = {int(n): y for n, y in x.items()}
            setattr(self, k, x)
        return self


def versioned_rule(rule: MonotoneRule, cut: int, at: int) -> MonotoneRule:
    """The rule as it is at a cut: messages cross edges up to event `at` only."""
    return replace(rule, name=f"{rule.name}@{cut}", along=lambda x, w, q: F.when(q <= at, rule.along(x, w, q)))


def in_batches(graph: LiveGraph, events: DataFrame, batches: int) -> LiveGraph:
    """Feed events by seq in equal batches."""
    last = events.agg(F.max("seq")).first()[0] or 0
    for i in range(batches):
        graph.ingest(events.filter((F.col("seq") > last * i // batches) & (F.col("seq") <= last * (i + 1) // batches)))
    return graph


def with_parent(state: DataFrame, edges: DataFrame, value: str, weighted: bool = False) -> DataFrame:
    """v, value, parent: of the neighbours from which the value comes the one with the least id; null at the source."""
    step = F.col("weight") if weighted else F.lit(1)
    up = state.select(F.col("v").alias("src"), F.col(value).alias("_up"))
    found = edges.join(up, "src").select(F.col("dst").alias("v"), F.col("src").alias("parent"), (F.col("_up") + step).alias(value)).join(state, ["v", value], "left_semi")
    return state.join(found.groupBy("v").agg(F.min("parent").alias("parent")), "v", "left")
