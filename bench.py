"""

BENCH_SF_DIR (default /root/testdata/sf0.1) names the tables, BENCH_CPUS the local cores.
Views are loaded before the clock starts; a query's seconds cover ingest, propagation and a count
of the state. Live and construction-only runs over `purchase` take BATCHES batches; the sources of the
multi-source runs lie in the largest component. Steps that would begin after BENCH_SECONDS (default 240) after
the warm-up are left out and named under `skipped`, so that the line is always printed.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
BATCHES = 10
SECONDS = float(os.environ.get("BENCH_SECONDS", "240"))


class Late(Exception):
    """The time for new steps is over."""


def main() -> None:
    start = None
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.checkpoint.dir", f"file://{tempfile.mkdtemp(prefix='bench-')}").config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from livemono import queries as q
    from livemono.operators import rules, snapshots, static_graph, topology
    from livemono.operators.graph import LiveGraph, in_batches, oriented
    from livemono.operators.ingest import construct_only
    from livemono.operators.metrics import disk_bytes, edges_at, events_per_second, overhead, work_per_event
    from livemono.plans.lineage import written
    from livemono.plans.ship import ship
    from livemono.sources.views import load_view, rmat

    ship(spark)
    took: dict[str, float] = {}
    skipped: list[str] = []

    def clock(name, step):
        began = time.perf_counter()
        if start is not None and began - start > SECONDS:
            skipped.append(name)
            raise Late(name)
        out = step()
        took[name] = round(time.perf_counter() - began, 3)
        print(name, took[name], file=sys.stderr, flush=True)
        return out

    views = {v: load_view(spark, SF, v) for v in ("activity", "purchase")}
    for scale in (12,):
        views[f"rmat{scale}"] = written(rmat(spark, scale), "rmat")
    events = {v: df.count() for v, df in views.items()}
    first = {v: df.filter("seq = 1").first()["src"] for v, df in views.items()}
    rates: dict[str, float] = {}
    work: dict[str, dict] = {}
    made = {"bfs": rules.bfs, "sssp": rules.sssp, "cc": rules.components, "st": rules.reach_mask}

    def live(view: str, kind: str, batches: int = 2, hops: int = 3) -> None:
        def step():
            g = LiveGraph(spark, hops=hops).register(made[kind]())
            if kind != "cc":
                g.init(g.rules[0].name, first[view])
            in_batches(g, views[view], batches).state().count()
            return g

        g = clock(f"live_{kind}_{view}", step)
        rates[f"live_{kind}_{view}"] = round(events_per_second(events[view], took[f"live_{kind}_{view}"]))
        work[f"{kind}_{view}"] = {k: round(x, 3) for k, x in work_per_event(g.log, events[view]).items()}

    def builds():
        clock("construct_activity", lambda: construct_only(views["activity"], 2).count())
        clock("construct_purchase", lambda: construct_only(views["purchase"], BATCHES).count())
        csr = clock("static_build_purchase", lambda: written(static_graph.build_csr(views["purchase"]), "csr"))
        clock("static_bfs_purchase", lambda: static_graph.static_bfs(static_graph.csr_edges(csr), first["purchase"]).count())

    def cuts():
        cut = events["activity"] // 2
        g = LiveGraph(spark, hops=3).register(rules.bfs()).init("level", first["activity"])
        g.ingest(views["activity"].filter(F.col("seq") <= cut))
        clock("cut_live", lambda: written(g.state(), "cut").count())
        clock("cut_recompute", lambda: static_graph.static_run(rules.bfs(), oriented(views["activity"].filter(F.col("seq") <= cut)), first["activity"]).count())
        nearly = views["activity"].filter((F.col("seq") > cut) & (F.col("seq") <= cut * 5 // 4))
        twin = LiveGraph(spark, hops=3).register(rules.bfs()).resume(g.manifest())
        clock("batch_without_cut", lambda: twin.ingest(nearly))
        g.cut(cut * 9 // 8)
        clock("batch_with_cut", lambda: g.ingest(nearly))

    def sources():
        inside = topology.sources_inside(static_graph.contract(oriented(views["purchase"])), 60)

        def step(k):
            g = LiveGraph(spark, hops=3).register(rules.reach_mask())
            for i, v in enumerate(inside[:k]):
                g.init("mask", v, 1 << i)
            in_batches(g, views["purchase"], 1).state().count()

        for k in (1, 60):
            clock(f"multi_st_{k}", lambda k=k: step(k))

    def series():
        clock("cuts_series_3", lambda: snapshots.series(rules.bfs(), views["activity"], q.cut_list(spark, SF, "activity"), first["activity"]).count())

    def warm():
        clock("warm_up", lambda: in_batches(LiveGraph(spark, hops=2).register(rules.bfs()).init("level", first["activity"]), views["activity"].filter("seq <= 2000"), 1).state().count())

    warm()
    start = time.perf_counter()
    steps = {
        "builds": builds,
        "live_bfs_activity": lambda: live("activity", "bfs"),
        "live_bfs_purchase": lambda: live("purchase", "bfs", BATCHES, 2),
        "cuts": cuts,
        "live_cc_activity": lambda: live("activity", "cc"),
        "live_bfs_rmat12": lambda: live("rmat12", "bfs"),
        "sources": sources,
        "series": series,
    }
    for name, step in steps.items():
        try:
            if time.perf_counter() - start > SECONDS:
                skipped.append(name)
            else:
                step()
        except Late as late:
            print("left out from", late, file=sys.stderr, flush=True)
    over = {
        "live_bfs_over_construct_purchase": (("live_bfs_purchase",), ("construct_purchase",)),
        "live_over_dynamic_plus_static": (("live_bfs_purchase",), ("construct_purchase", "static_bfs_purchase")),
        "static_build_over_construct": (("static_build_purchase",), ("construct_purchase",)),
        "recompute_over_live_cut": (("cut_recompute",), ("cut_live",)),
        "sources_60_over_1": (("multi_st_60",), ("multi_st_1",)),
        "batch_with_cut_over_without": (("batch_with_cut",), ("batch_without_cut",)),
    }
    ratios = {k: sum(took[n] for n in up) / sum(took[n] for n in down) for k, (up, down) in over.items() if all(n in took for n in (*up, *down))}
    if {"live_bfs_purchase", "construct_purchase"} <= set(took):
        ratios["live_rate_over_construct_rate"] = overhead(1 / took["live_bfs_purchase"], 1 / took["construct_purchase"])
    total = round(sum(s for n, s in took.items() if n != "warm_up"), 3)
    sizes = {"edges_at_cuts": [r["pairs"] for r in edges_at(views["activity"], q.cut_list(spark, SF, "activity")).orderBy("cut_id").collect()], "purchase_bytes": disk_bytes(views["purchase"])}
    print(json.dumps({"metric": "headline_total", "value": total, "unit": "sec", "queries": took, "sf": os.path.basename(SF.rstrip("/")), "events_per_second": rates, "ratios": {k: round(x, 3) for k, x in ratios.items()}, "work_per_event": work, "sizes": sizes, "batches": BATCHES, "skipped": skipped}))
    spark.stop()


if __name__ == "__main__":
    main()
