"""What larger tables showed."""

import pytest

from typedcom.model import TypedGraph
from typedcom.operators import dynamic as dy
from typedcom.operators import search as se
from typedcom.rules import RuleSet


def graph(spark, n, edges):
    return TypedGraph(spark.createDataFrame([(v, "A", v) for v in range(1, n + 1)], "id long, label string, key long"), spark.createDataFrame(edges, "src long, dst long"))


@pytest.mark.parametrize("below", [se.SEND_BELOW, 1, 0])
def test_a_probed_vertex_may_lose_all_its_edges(spark, below):
    """The graph sent to the workers, dealt to the tasks, or read in supersteps."""
    g, s = graph(spark, 7, [(1, 2), (1, 3), (2, 3), (4, 5), (4, 6), (5, 6)]), RuleSet.of("A>A 2")
    q = spark.createDataFrame([(v, v) for v in (1, 3, 4, 7)], "query_id long, q long")
    kept = se.open_searches(g, s, q, below)
    for op, edges, want in (("del", [(1, 3), (2, 3)], {1: 0, 3: 0, 4: 3, 7: 0}), ("add", [(1, 7), (2, 7)], {1: 3, 3: 0, 4: 3, 7: 3})):
        real = dy.normalised(g, spark.createDataFrame([(op, *e) for e in edges], "op string, src long, dst long"))
        g = dy.with_changes(g, real)
        kept = se.update_searches(g, s, kept, real, below)
        assert {r["q"]: r["size"] for r in kept.collect()} == want


def test_a_task_of_a_superstep_takes_many_queries(spark, monkeypatch):
    g = graph(spark, 20, [(v, v + 1) for v in range(1, 20)] + [(1, 20)])
    dealt = []
    monkeypatch.setattr(se, "_dealt", lambda df, key, chunks, own=se._dealt: dealt.append(chunks) or own(df, key, chunks))
    found = se.search_local_indexed(g, RuleSet.of("A>A 2"), g.vertices.selectExpr("id AS query_id", "id AS q"), send_below=0, ahead=64)
    assert [r["size"] for r in found.collect()] == [20] * 20 and set(dealt) == {1}


def test_nearest_vectors_are_no_rows_of_pairs(spark, monkeypatch):
    """More pairs than blocks, many equal vectors, one null and one of zeros: as SQL orders them, and no pair is joined."""
    import duckdb
    import numpy as np

    from typedcom.functions import nearest
    from typedcom.sources.builders import knn

    r = np.random.default_rng(5)
    own = [[float(x) for x in np.float32(r.integers(-3, 4, 6))] for _ in range(40)]
    rows = [(7 * i, own[i % 40]) for i in range(300)] + [(5001, None), (5002, [0.0] * 6)]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    near = knn(t, 3)
    assert "Join" not in near._jdf.queryExecution().toString()
    have = sorted(tuple(x) for x in near.collect())
    db = duckdb.connect()
    db.execute("CREATE TABLE embeddings (vec_id BIGINT, embedding FLOAT[])")
    db.executemany("INSERT INTO embeddings VALUES (?, ?)", rows)
    from typedcom.registry import oracle_sql

    assert have == sorted(db.execute(oracle_sql()["vectors_knn_graph"]).fetchall())
    monkeypatch.setattr(nearest, "COLUMNS", 16)
    ids, vectors, null = np.arange(40) * 7, np.array(own), np.zeros(40, bool)
    few = nearest.nearest(ids, vectors, null, np.arange(40), 3)
    monkeypatch.setattr(nearest, "COLUMNS", 64)
    assert all((a == b).all() for a, b in zip(few, nearest.nearest(ids, vectors, null, np.arange(40), 3), strict=True))


def test_edges_get_their_labels_once(spark):
    g = graph(spark, 4, [(1, 2), (2, 3)])
    assert sorted(tuple(r) for r in g.arcs.collect()) == [(1, 2, "A", "A"), (2, 1, "A", "A"), (2, 3, "A", "A"), (3, 2, "A", "A")]
    plan = g.arcs._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 2 and "Union" not in plan
