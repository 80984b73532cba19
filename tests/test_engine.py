"""DataFrame operators against the in-memory ones, on small random graphs."""

import random

import pytest

from typedcom.model import TypedGraph
from typedcom.operators import baselines as bl
from typedcom.operators import counts as cn
from typedcom.operators import detect as dt
from typedcom.operators import dynamic as dy
from typedcom.operators import kernels as K
from typedcom.operators import mining as mi
from typedcom.operators import rounds as ro
from typedcom.operators import search as se
from typedcom.operators.components import components
from typedcom.rules import Rule, RuleSet


def graph(spark, label, edges) -> TypedGraph:
    v = spark.createDataFrame([(i, x, i) for i, x in label.items()], "id long, label string, key long")
    e = spark.createDataFrame([tuple(sorted(x)) for x in edges] or [(0, 0)], "src long, dst long").where("src <> dst").distinct()
    return TypedGraph(v, e).saved()


@pytest.fixture(scope="module")
def case(spark):
    r = random.Random(4)
    label = {i: r.choice("abc") for i in range(60)}
    edges = {(i, j) for j in range(60) for i in range(j) if r.random() < 0.12}
    s = RuleSet.of("a>b 2, b>a 1, b>c 2, c>b 1")
    return graph(spark, label, edges), s, K.Graph.of(label, edges, s.rows())


def rounds_of(df):
    return {r["id"]: K.INF if r["r"] is None else r["r"] for r in df.collect()}


def test_rules():
    s = RuleSet([Rule("a", "b", 1), Rule("a", "b", 3), Rule("b", "a", 2)])
    assert s.rows() == [("a", "b", 3), ("b", "a", 2)] and s.avg_cardinality() == 2.5
    assert s.relaxed().rows() == [("a", "b", 2), ("b", "a", 2)]
    with pytest.raises(ValueError):
        Rule("a", "b", 0)


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(50)] + [(100, 101), (101, 102), (7, 7)], "src long, dst long")
    got = {r["id"]: r["component_id"] for r in components(e).collect()}
    assert got == dict.fromkeys(range(51), 0) | dict.fromkeys((100, 101, 102), 100)
    assert components(e.limit(0)).count() == 0


def test_all_peels_agree(case):
    g, s, k = case
    want = K.peel(k)
    comm = K.component_ids(k, K.survivors(k, k.label))
    for d in (dt.detect_sync(g, s), dt.detect_frontier(g, s, counted=False, finish_below=0), dt.detect_frontier(g, s, finish_below=0), dt.detect_frontier(g, s)):
        assert rounds_of(d.rounds) == want
        assert {r["id"]: r["community_id"] for r in d.communities.collect()} == comm
    d = dt.detect_frontier(g, s, local_cascade=True, finish_below=0)
    assert {r["id"]: r["community_id"] for r in d.communities.collect()} == comm
    ops = {r["method"]: r for r in dt.operation_counts(g, s, dt.detect_frontier(g, s).rounds).collect()}
    assert ops["frontier"]["notices"] <= 2 * g.edges.count()
    assert ro.round_violations(g, s, ro.round_index(g, s)).count() == 0


def test_counts_and_checks(case):
    g, s, k = case
    ok = {r["id"]: r["ok"] for r in cn.qualified(g, s).collect()}
    assert ok == {v: k.qualified(v, set(k.label)) for v in k.label}
    core = dt.detect_frontier(g, s)
    for r in core.communities.select("community_id").distinct().collect():
        assert cn.is_community(g, s, core.communities.where(core.communities["community_id"] == r[0])).first()["valid"]


def test_searches(spark, case):
    g, s, k = case
    qs = sorted(k.label)[:6]
    q = spark.createDataFrame([(i, v) for i, v in enumerate(qs)], "query_id long, q long")
    exact, greedy = ({r["q"]: r for r in f(g, s, q).collect()} for f in (se.search_exact, se.search_greedy))
    local = {r["q"]: r for r in se.search_local(g, s, q).collect()}
    index = {r["q"]: r for r in se.search_local_indexed(g, s, q, mode="jump").collect()}
    steps = {r["q"]: r for r in se.search_local_indexed(g, s, q, send_below=0, ahead=2).collect()}
    for v in qs:
        home = K.home(k, v)
        if not home:
            assert {x[v]["status"] for x in (exact, greedy, local, index, steps)} == {"empty"}
            continue
        assert exact[v]["size"] <= greedy[v]["size"] <= len(home)
        assert local[v]["trace"] == index[v]["trace"] == steps[v]["trace"] and local[v]["members"] == index[v]["members"] == steps[v]["members"]
        assert exact[v]["size"] <= local[v]["size"]


def test_round_index_follows_changes(spark, case):
    g, s, k = case
    before = ro.round_index(g, s)
    have = {(r["src"], r["dst"]) for r in g.edges.collect()}
    r = random.Random(9)
    adds = [e for e in ((a, b) for a in range(60) for b in range(a + 1, 60)) if e not in have and r.random() < 0.01]
    dels = [e for e in sorted(have) if r.random() < 0.08]
    ch = spark.createDataFrame([("add", *e) for e in adds] + [("del", *e) for e in dels], "op string, src long, dst long")
    new = K.Graph.of(k.label, (have | set(adds)) - set(dels), s.rows())
    for mode, one in (("jump", 0), ("jump", ro.ONE_TASK), ("literal", ro.ONE_TASK)):
        assert rounds_of(dy.update_rounds(g, s, before, ch, mode, one)) == K.peel(new)
    upd = dy.update_detection(g, s, dt.detect_frontier(g, s), ch)
    assert {x["id"]: x["community_id"] for x in upd.communities.collect()} == K.component_ids(new, K.survivors(new, new.label))


def _batches(k, edges, r, n):
    """Batches of changes, with edges that are there, edges that are not, repeats, and edges added and deleted at once; and the edges after each."""
    have, out = set(edges), []
    for _ in range(n):
        pairs = [tuple(sorted(r.sample(sorted(k.label), 2))) for _ in range(12)]
        dels = r.sample(sorted(have), 10) + pairs[:3]
        adds = pairs + r.sample(sorted(have), 2)
        have = (have | set(adds)) - set(dels)
        rows = [("add", *e) for e in adds] + [("add", *adds[0][::-1])] + [("del", *e) for e in dels] + [("del", *dels[0])]
        r.shuffle(rows)
        out.append((rows, set(have)))
    return out


def test_batches_follow_each_other(spark, case):
    g, s, k = case
    edges = {(r["src"], r["dst"]) for r in g.edges.collect()}
    d, kept, now = dt.detect_frontier(g, s), {}, g
    qs = spark.createDataFrame([(i, v) for i, v in enumerate([*sorted(k.label)[:8], 999])], "query_id long, q long")
    for way, below in (("sent", se.SEND_BELOW), ("supersteps", 0)):
        kept[way] = se.open_searches(g, s, qs, below, ahead=2)
    for rows, have in _batches(k, edges, random.Random(3), 3):
        ch = spark.createDataFrame([*rows, ("add", 1, 777), ("del", 1, 1)], "op string, src long, dst long")
        new = K.Graph.of(k.label, have, s.rows())
        real = dy.normalised(now, ch)
        d, now = dy.update_detection(now, s, d, ch), dy.with_changes(now, real)
        assert {(r["src"], r["dst"]) for r in now.edges.collect()} == have
        core = K.survivors(new, new.label)
        comp = K.component_ids(new, core)
        assert rounds_of(d.rounds) == K.peel(new) and {r["id"]: r["community_id"] for r in d.communities.collect()} == comp
        for way, below in (("sent", se.SEND_BELOW), ("supersteps", 0)):
            kept[way] = se.update_searches(now, s, kept[way], real, below, ahead=2)
            for r in kept[way].collect():
                m = set(r["members"])
                assert (r["status"] == "found") == (r["q"] in core), (way, r)
                assert not m or r["q"] in m and all(new.qualified(v, m) for v in m) and K.reach(new, m, r["q"]) == m


def test_a_chain_readmits_who_fell_before(spark):
    """Triangle and two paths: each batch closes one path into a ring of its own."""
    label = dict.fromkeys([1, 2, 3, 10, 11, 12, 20, 21, 22], "A")
    g = graph(spark, label, [(1, 2), (2, 3), (1, 3), (10, 11), (11, 12), (20, 21), (21, 22)])
    s = RuleSet.of("A>A 2")
    d = dt.detect_frontier(g, s)
    for edge, want in (((10, 12), 6), ((20, 22), 9)):
        d = dy.update_detection(d.graph, s, d, spark.createDataFrame([("add", *edge), ("del", 5, 6)], "op string, src long, dst long"))
        assert d.communities.count() == want == d.rounds.where("r is null").count()


def test_large_communities_and_probe_limits_give_the_whole_community(spark, case, monkeypatch):
    g, s, k = case
    q = spark.createDataFrame([(i, v) for i, v in enumerate(sorted(k.label)[:6])], "query_id long, q long")
    for r in se.search_local_indexed(g, s, q, max_probe=1).collect():
        home = K.home(k, r["q"])
        assert r["status"] in ("limit", "empty", "found") and (r["status"] != "limit" or set(r["members"]) == home and r["size"] == len(home))


def test_mining_gives_back_a_community(spark, case):
    g, s, k = case
    c = dt.detect_frontier(g, s).communities
    members = c.where(c["community_id"] == c.agg({"community_id": "min"}).first()[0])
    mined = mi.mine_rules(g, members)
    again = K.Graph.of(k.label, [(r["src"], r["dst"]) for r in g.edges.collect()], mined.rows(), mined.concerned)
    ids = {r["id"] for r in members.collect()}
    assert ids <= K.survivors(again, again.label)


def test_baselines(spark):
    label = dict.fromkeys(range(8), "a")
    edges = [(0, 1), (1, 2), (0, 2), (2, 3), (3, 4), (4, 5), (3, 5), (5, 6), (0, 3), (1, 3)]
    g = graph(spark, label, edges)
    d = {r["id"]: r["d"] for r in bl.core_numbers(g).collect()}
    assert d == {0: 3, 1: 3, 2: 3, 3: 3, 4: 2, 5: 2, 6: 1, 7: 0}
    t = {(r["src"], r["dst"]): r["trussness"] for r in bl.truss_numbers(g).collect()}
    assert t[0, 1] == 4 and t[3, 4] == 3 and t[5, 6] == 2
    assert bl.motif_triangles(g).first()["n"] == 5


def test_empty_graph(spark):
    g = graph(spark, {0: "a"}, [])
    d = dt.detect_frontier(g, RuleSet.of("a>a 1"))
    assert d.communities.count() == 0 and d.rounds.first()["r"] == 1
    single = dt.detect_frontier(g, RuleSet.of("b>a 1"))
    assert single.communities.count() == 1 and single.where(min_size=2).count() == 0


def test_unproven_is_null(spark):
    g = graph(spark, {i: "a" for i in range(4)}, [(0, 1), (1, 2), (2, 3), (0, 3)])  # a ring: no triangle
    assert [se.has_clique(g, 3, nodes=n).first()["has"] for n in (0, 200_000)] == [None, False]
    assert [se.min_core_subgraph(g, 2, nodes=n).first()["size"] for n in (0, 200_000)] == [None, 4]


def test_greedy_of_large_communities(spark, case):
    """Distributed cascades end in communities from which no vertex can go, of the same kind as in one task."""
    g, s, k = case
    q = spark.createDataFrame([(0, min(K.survivors(k, k.label)))], "query_id long, q long")
    for r in se.search_greedy(g, s, q, most=20, batch=60).collect():
        m = set(r["members"])
        assert r["status"] == "found" and r["q"] in m and all(k.qualified(v, m) for v in m) and K.reach(k, m, r["q"]) == m
        assert K.minimal(k, m, r["q"]) and r["home_size"] == len(K.home(k, r["q"]))
    core = K.survivors(k, k.label)
    sub = g.induced(spark.createDataFrame([(v,) for v in core], "id long"))
    got: dict = {}
    for r in se.cascades(sub, s, spark.createDataFrame([(v,) for v in sorted(core)[:8]], "id long")).collect():
        got.setdefault(r["v"], set()).add(r["id"])
    assert got == {v: core - K.survivors(k, core - {v}) for v in sorted(core)[:8]}
