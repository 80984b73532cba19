"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

python bench.py            the headline queries
python bench.py sweep [detect|search|changes|synthetic ...]   parameter sweeps, one JSON line per setting
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def session() -> SparkSession:
    s = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def headline(spark: SparkSession) -> dict[str, float]:
    from typedcom.operators import baselines as bl
    from typedcom.operators import detect as dt
    from typedcom.operators import rounds as ro
    from typedcom.operators import search as se
    from typedcom.registry.cases import RULES
    from typedcom.registry.spark_queries import graph

    took: dict[str, float] = {}

    def run(name, f):
        t = time.perf_counter()
        out = f()
        out = out.count() if hasattr(out, "count") and hasattr(out, "columns") else out
        took[name] = round(time.perf_counter() - t, 2)
        return out

    made = {}
    for name in ("trade", "co2", "marketf"):
        run(f"build_{name}", lambda n=name: made.__setitem__(n, graph(spark, SF, n)))
    run("detect_trade", lambda: dt.detect_frontier(made["trade"], RULES["F1c"]).communities)
    run("detect_market_f", lambda: dt.detect_frontier(made["marketf"], RULES["F3"]).communities)
    run("detect_copurchase_many", lambda: dt.detect_frontier(made["co2"], RULES["F2a"]).communities)
    run("detect_sync_copurchase", lambda: dt.detect_sync(made["co2"], RULES["F2a"]).communities)
    run("detect_market_supersteps", lambda: dt.detect_frontier(made["marketf"], RULES["F3m"], finish_below=0).rounds)
    run("mindegree_market_f", lambda: bl.mindegree_detect(made["marketf"], 16).communities)
    run("round_index_market_f", lambda: ro.round_index(made["marketf"], RULES["F3"]))
    core = dt.detect_frontier(made["co2"], RULES["F2a"]).communities.orderBy("id").limit(100)
    q = core.select(F.col("id").alias("query_id"), F.col("id").alias("q"))
    for name, f in (("search_exact_100", se.search_exact), ("search_greedy_100", se.search_greedy), ("search_local_100", se.search_local), ("search_indexed_100", se.search_local_indexed)):
        run(name, lambda f=f: f(made["co2"], RULES["F2a"], q))
    return took


CAP = 1e4


def _timed(f) -> tuple[float | str, object]:
    """Seconds of a call, or "inf" beyond the cap, and its result."""
    t = time.perf_counter()
    out = f()
    took = time.perf_counter() - t
    return (round(took, 2) if took <= CAP else "inf"), out


def detect_sweep(spark: SparkSession, sf: str, tell) -> None:
    """Detection by cardinality on each graph: seconds by method, counter table, operations."""
    from typedcom import workloads as wl
    from typedcom.functions import measures as ms
    from typedcom.operators import detect as dt
    from typedcom.registry.spark_queries import graph

    for name, labels in (("marketf", "CPS"), ("trade", "OPS"), ("activity", "UKT"), ("cof", ("ECONOMY", "LARGE", "MEDIUM", "SMALL"))):
        g = graph(spark, sf, name)
        for k in range(2, 10):
            s = wl.gen_rules(labels, k, 3)
            row = {"sweep": "detect by cardinality", "graph": name, "k": k, "sf": sf.rpartition("sf")[2]}
            row["counters_s"], d = _timed(lambda: (d := dt.detect_frontier(g, s), d.communities.count())[0])
            if k in (2, 5, 9):
                row["rescan_s"], _ = _timed(lambda: dt.detect_frontier(g, s, counted=False, finish_below=0).communities.count())
                row["sync_s"], _ = _timed(lambda: dt.detect_sync(g, s).communities.count())
                row["supersteps_s"], _ = _timed(lambda: dt.detect_frontier(g, s, finish_below=0).communities.count())
            c = ms.counter_cost(g, s)
            tell(row | d.stats | {"counter_s": round(c["counter_seconds"], 2), "counter_bytes": c["counter_bytes"], "members": d.rounds.where("r is null").count()})


def search_sweep(spark: SparkSession, sf: str, tell, n: int = 100) -> None:
    """Search by cardinality: mean seconds of n queries, answers beyond limits, probes, sizes over the best known, home size, index; and queries with empty answers."""
    from typedcom import workloads as wl
    from typedcom.functions import measures as ms
    from typedcom.operators import detect as dt
    from typedcom.operators import search as se
    from typedcom.registry.spark_queries import KEY, graph

    for name, labels in (("cof", ("ECONOMY", "LARGE", "MEDIUM", "SMALL")), ("marketf", "CP")):
        g = graph(spark, sf, name)
        for k in range(2, 10):
            s = wl.gen_rules(labels, k, 3)
            d = dt.detect_frontier(g, s)
            ids = {"found": d.communities.select("id"), "empty": d.rounds.where("r is not null").select("id")}
            for kind, some in ids.items():
                q = wl.pick_query(some.withColumn("key", KEY()), 5, n).cache()
                if not (m := q.count()):
                    continue
                row, all_ = {"sweep": "search by cardinality", "graph": name, "k": k, "sf": sf.rpartition("sf")[2], "answers": kind, "queries": m}, None
                methods = {"exact": lambda: se.search_exact(g, s, q, nodes=300, most=60), "greedy": lambda: se.search_greedy(g, s, q) if name == "cof" else se.search_home(g, s, q, "greedy", most=60), "local": lambda: se.search_local(g, s, q), "indexed": lambda: se.search_local_indexed(g, s, q)}
                for method, f in methods.items():
                    took, found = _timed(lambda f=f: (x := f().cache(), x.count())[0])
                    a = found.agg(F.avg("probe_size").alias("probe"), F.max("home_size").alias("home"), F.sum((F.col("status") == "limit").cast("int")).alias("limit"), F.sum(F.col("optimal").cast("int")).alias("proven")).first()
                    row |= {f"{method}_mean_s": round(took / m, 4) if took != "inf" else "inf"}
                    if method in ("exact", "greedy"):
                        row |= {f"{method}_beyond_limit": a["limit"], "home": a["home"]} | ({"exact_proven": a["proven"]} if method == "exact" else {})
                    else:
                        row |= {f"{method}_probe": round(a["probe"], 1)}
                    own = found.where("status = 'found'").select("q", "status", "size").withColumn("method", F.lit(method))
                    all_ = own if all_ is None else all_.unionByName(own)
                if kind == "found":
                    row |= {f"{r['method']}_ratio": round(r["r"], 3) for r in ms.size_ratio(all_).groupBy("method").agg(F.avg("ratio").alias("r")).collect()}
                    row["index_bytes"] = ms.index_size(found).agg(F.max("index_bytes")).first()[0]
                tell(row)


def change_sweep(spark: SparkSession, sf: str, tell) -> None:
    """Kept searches, rounds and communities under shares of changed edges, against starting again."""
    from typedcom import workloads as wl
    from typedcom.operators import detect as dt
    from typedcom.operators import dynamic as dy
    from typedcom.operators import search as se
    from typedcom.registry.cases import RULES
    from typedcom.registry.spark_queries import KEY, graph

    for name, s in (("cof", RULES["F5"]), ("marketf", RULES["F3"])):
        g = graph(spark, sf, name)
        d = dt.detect_frontier(g, s)
        d.rounds.count()
        q = wl.pick_query(d.communities.select("id").withColumn("key", KEY()), 5, 20 if name == "cof" else 5)
        q = q.cache()
        kept = se.open_searches(g, s, q)
        for share in (0.01, 0.1, 0.2, 0.3, 0.4, 0.5):
            real = dy.normalised(g, wl.gen_changes(g, share, 3))
            new = dy.with_changes(g, real).saved()
            row = {"sweep": "changes", "graph": name, "share": share, "sf": sf.rpartition("sf")[2], "changes": real.count(), "queries": q.count()}
            row["search_update_s"], after = _timed(lambda: se.update_searches(new, s, kept, real))
            row["search_again_s"], fresh = _timed(lambda: se.open_searches(new, s, q))
            row["detect_update_s"], _ = _timed(lambda: dy.update_detection(g, s, d, real).communities.count())
            row["detect_again_s"], _ = _timed(lambda: dt.detect_frontier(new, s).communities.count())
            row["other_status"] = after.select("query_id", "status").exceptAll(fresh.select("query_id", "status")).count()
            tell(row)


def synthetic_sweep(spark: SparkSession, tell) -> None:
    """Growth with vertices, degree and labels, k = 3: detection, and local search of ten queries."""
    from typedcom import workloads as wl
    from typedcom.operators import detect as dt
    from typedcom.operators import search as se
    from typedcom.sources.builders import synthetic

    for what, values in (("vertices", ((50_000, 20, 20), (100_000, 20, 20), (200_000, 20, 20))), ("degree", ((50_000, 10, 20), (50_000, 40, 20))), ("labels", ((50_000, 20, 10), (50_000, 20, 40)))):
        for n, degree, labels in values:
            g = synthetic(spark, n, degree, labels).saved()
            s = wl.gen_rules([f"L{i}" for i in range(4)], 3, 3, equal=True)
            row = {"sweep": f"synthetic by {what}", "vertices": n, "degree": degree, "labels": labels, "edges": g.edges.count()}
            row["counters_s"], d = _timed(lambda: (d := dt.detect_frontier(g, s), d.communities.count())[0])
            row["supersteps_s"], _ = _timed(lambda: dt.detect_frontier(g, s, finish_below=0).rounds.count())
            row["members"] = d.communities.count()
            q = wl.pick_query(d.communities.select("id", F.col("id").alias("key")), 5, 10).cache()
            for method, f in (("local", se.search_local), ("indexed", se.search_local_indexed)):
                took, found = _timed(lambda f=f: (x := f(g, s, q, max_probe=300).cache(), x.count())[0])
                a = found.agg(F.avg("probe_size").alias("probe"), F.sum((F.col("status") == "limit").cast("int")).alias("limit")).first()
                row |= {f"{method}_mean_s": round(took / max(1, q.count()), 3), f"{method}_probe": a["probe"], f"{method}_beyond_limit": a["limit"]}
            tell(row)


def sweep(spark: SparkSession, only: list[str]) -> None:
    """The published experiments' parameters; one JSON line per setting."""
    tell = lambda row: print(json.dumps(row), flush=True)
    small = "/root/testdata/sf0.01"
    parts = {"detect": lambda: detect_sweep(spark, SF, tell), "search": lambda: search_sweep(spark, small, tell), "changes": lambda: change_sweep(spark, small, tell), "synthetic": lambda: synthetic_sweep(spark, tell)}
    for name in only or parts:
        parts[name]()


if __name__ == "__main__":
    spark = session()
    if sys.argv[1:2] == ["sweep"]:
        sweep(spark, sys.argv[2:])
    else:
        q = headline(spark)
        print(json.dumps({"metric": "headline_total", "value": round(sum(q.values()), 2), "unit": "sec", "queries": q, "sf": SF.rstrip("/").rpartition("sf")[2]}))
    spark.stop()
