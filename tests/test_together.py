"""Parts of a query that run at the same time, and what they share."""

import random
import threading
from itertools import combinations

import pytest

from typedcom.functions import measures as ms
from typedcom.model import TypedGraph
from typedcom.operators import baselines as bl
from typedcom.operators import kernels
from typedcom.operators import search as se
from typedcom.plans.together import together
from typedcom.rules import RuleSet


def graph(spark, labels, edges):
    return TypedGraph(spark.createDataFrame([(v, x, v) for v, x in labels.items()], "id long, label string, key long"), spark.createDataFrame(edges, "src long, dst long"))


def test_parts_run_at_once_and_keep_their_order():
    meet = threading.Barrier(3)
    assert together([lambda i=i: (meet.wait(20), i)[1] for i in range(3)]) == [0, 1, 2] and together([]) == []
    with pytest.raises(ZeroDivisionError):
        together([lambda: 1, lambda: 1 // 0])


@pytest.mark.parametrize("block", [3, 2_048])
def test_similar_pairs_are_no_rows(spark, monkeypatch, block):
    """More profiles than a block, some vertices alike, some without neighbours, communities told apart by a column: as all pairs of vertices give it."""
    monkeypatch.setattr(ms, "BLOCK", block)
    r = random.Random(3)
    labels = {v: r.choice("AB") for v in range(1, 41)}
    edges = sorted({tuple(sorted(r.sample(range(1, 37), 2))) for _ in range(150)})
    g = graph(spark, labels, edges)
    sets = {(k, c): r.sample(range(1, 41), n) for k, c, n in ((2, 1, 30), (2, 2, 1), (3, 1, 12))}
    found = spark.createDataFrame([(k, c, v, labels[v]) for (k, c), own in sets.items() for v in own], "k long, community_id long, id long, label string")
    sim = ms.community_similarity(g, found, ["k"])
    have = {(x["k"], x["community_id"], x["label"]): (round(x["avg_sim"], 9), x["pairs"]) for x in sim.collect()}
    n = {v: {x: sum(1 for a, b in edges if (a == v and labels[b] == x) or (b == v and labels[a] == x)) for x in "AB"} for v in labels}
    want = {}
    for (k, c), own in sets.items():
        for x in "AB":
            s = [(sum(min(n[u][y], n[v][y]) for y in "AB"), sum(max(n[u][y], n[v][y]) for y in "AB")) for u, v in combinations([v for v in own if labels[v] == x], 2)]
            if s:
                want[k, c, x] = (round(sum(a / b if b else 0.0 for a, b in s) / len(s), 9), len(s))
    assert have == want


def test_similarity_of_a_graph_without_edges(spark):
    g = graph(spark, {1: "A", 2: "A", 3: "B"}, [])
    found = spark.createDataFrame([(1, v, x) for v, x in ((1, "A"), (2, "A"), (3, "B"))], "community_id long, id long, label string")
    assert [tuple(r) for r in ms.community_similarity(g, found).collect()] == [(1, "A", 0.0, 1)]


def test_searches_share_a_reader(spark):
    """One table of typed degrees for searches by different rules on the same labels; it is still there after them."""
    g = graph(spark, dict.fromkeys(range(1, 10), "A"), [(1, 2), (1, 3), (2, 3), (4, 5), (5, 6), (4, 6), (6, 7), (8, 9)])
    q = g.vertices.selectExpr("id AS query_id", "id AS q")
    read = se.Reader(g, RuleSet.core(1, "A"))
    both = together([lambda k=k: {r["q"]: r["size"] for r in se.search_local_indexed(g, RuleSet.core(k, "A"), q, send_below=0, read=read).collect()} for k in (1, 2)])
    assert both == [dict.fromkeys(range(1, 10), 2), {v: 3 if v < 7 else 0 for v in range(1, 10)}]
    assert read.counts.count() == 9


def test_mined_sets_are_detected_and_searched_together(spark, sf, monkeypatch):
    from typedcom.registry import spark_queries as sq

    parts = []
    monkeypatch.setattr(sq, "together", lambda calls: parts.append(len(calls)) or together(calls))
    row = sq.f1_summary_search(spark, sf).first()
    assert len(parts) == 2 and parts[0] == parts[1] > 1 and 0 < row["min_f1"] <= row["max_f1"] <= 1


@pytest.mark.parametrize("few", [True, False])
def test_cores_and_their_components(spark, few):
    """In one task, or set at a time: as peeling each core from the start gives them."""
    r = random.Random(7)
    edges = sorted({tuple(sorted(r.sample(range(1 + b, 19 + b), 2))) for b in (0, 20) for _ in range(60 + b)} | {(41, 42), (42, 43), (18, 21)})
    g = graph(spark, dict.fromkeys(range(1, 46), "A"), edges)
    below = {} if few else {"finish_below": 0}
    cores = bl.core_numbers(g, **below)
    have, parts = {x["id"]: x["d"] for x in cores.collect()}, bl.core_components(g, cores, *([] if few else [0]))
    want = dict.fromkeys(range(1, 46), 0)
    for k in range(1, 45):
        left = [v for v, n in kernels.peel(kernels.Graph.of(dict.fromkeys(want, "A"), edges, [("A", "A", k)])).items() if n == kernels.INF]
        want |= dict.fromkeys(left, k)
    assert have == want and [k for k, _ in parts] == list(range(max(want.values()), 0, -1))
    for k, c in parts:
        inside = {v for v, n in want.items() if n >= k}
        ids = kernels.component_ids(kernels.Graph.of(dict.fromkeys(want, "A"), edges, [], {"A"}), inside)
        assert sorted((x["id"], x["component_id"]) for x in c.collect()) == sorted(ids.items())


def test_an_edge_is_joined_in_one_core_only(spark, monkeypatch):
    """Cores are neither peeled one by one nor joined from all their edges."""
    g = graph(spark, dict.fromkeys(range(1, 8), "A"), [(a, b) for a in range(1, 6) for b in range(a + 1, 6)] + [(5, 6), (6, 7)])
    monkeypatch.setattr(bl, "detect_frontier", None)
    read = []
    monkeypatch.setattr(bl, "components", lambda e, *ends, own=bl.components: read.append(e.count()) or own(e, *ends))
    parts = bl.core_components(g, bl.core_numbers(g), 0)
    assert {k: c.count() for k, c in parts} == {4: 5, 3: 5, 2: 5, 1: 7} and read == [10, 2]


def test_batches_of_a_stream_are_joined_in_the_session_of_the_queries(spark, tmp_path, monkeypatch):
    from typedcom.streaming import stream as st

    g = graph(spark, dict.fromkeys(range(1, 5), "A"), [(1, 2), (1, 3), (2, 3)])
    spark.createDataFrame([("del", 1, 3), ("add", 3, 4)], "op string, src long, dst long").coalesce(1).write.parquet(str(tmp_path / "in"))
    adaptive, seen, update = [], [], st.update_searches
    monkeypatch.setattr(st, "update_searches", lambda g, s, kept, changes: adaptive.append(changes.sparkSession.conf.get("spark.sql.adaptive.enabled")) or update(g, s, kept, changes))
    q = g.vertices.selectExpr("id AS query_id", "id AS q")
    stream = spark.readStream.schema("op string, src long, dst long").parquet(str(tmp_path / "in"))
    st.stream_search(stream, g, RuleSet.core(1, "A"), q, lambda df, i: seen.append(sorted((r["q"], r["size"]) for r in df.collect())), str(tmp_path / "cp")).awaitTermination()
    assert seen == [[(1, 2), (2, 2), (3, 2), (4, 2)]] and adaptive == ["true"]
