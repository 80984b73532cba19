"""The registered queries: each takes (spark, sf_dir) and returns a DataFrame."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import measures as ms
from ..model import TypedGraph, vertex_id
from ..operators import baselines as bl
from ..operators import counts as cn
from ..operators import detect as dt
from ..operators import dynamic as dy
from ..operators import mining as mi
from ..operators import rounds as ro
from ..operators import search as se
from ..operators.components import components
from ..plans.durable import cut, own_folder
from ..plans.together import together
from ..rules import Rule, RuleSet
from ..sources import builders as bd
from .. import workloads as wl
from .cases import GRAPH, RULES, START

MASK = (1 << 48) - 1
KEY = lambda c="id": F.col(c).bitwiseAND(F.lit(MASK))
Query = Callable[[SparkSession, str], DataFrame]


def graph(spark: SparkSession, d: str, name: str) -> TypedGraph:
    make = {
        "trade": lambda: bd.trade(spark, d),
        "co2": lambda: bd.copurchase(spark, d, 2),
        "co3": lambda: bd.copurchase(spark, d, 3),
        "cof": lambda: bd.copurchase(spark, d, 1, status="F", priority="1-URGENT"),
        "marketf": lambda: bd.market(spark, d),
        "market": lambda: bd.market(spark, d, None),
        "activity": lambda: bd.activity(spark, d),
        "purchase": lambda: bd.activity(spark, d, "purchase"),
        "corpus": lambda: bd.corpus(spark, d),
        "union": lambda: bd.union(spark, d),
    }
    return make[name]().saved()


def case(spark, d, name: str) -> tuple[TypedGraph, RuleSet]:
    return graph(spark, d, GRAPH[name]), RULES[name]


def _communities(d: dt.Detection) -> DataFrame:
    return d.communities.select("community_id", "label", KEY().alias("key"))


def _rounds(r: DataFrame) -> DataFrame:
    return r.select("label", KEY().alias("key"), F.col("r").cast("long").alias("r"))


def detection(name: str, method: str = "counters", finish: bool = True) -> Query:
    def run(spark, d):
        g, s = case(spark, d, name)
        kw = {} if finish else {"finish_below": 0}
        return _communities({"sync": lambda: dt.detect_sync(g, s), "rescan": lambda: dt.detect_frontier(g, s, counted=False, **kw), "counters": lambda: dt.detect_frontier(g, s, **kw), "cascade": lambda: dt.detect_frontier(g, s, local_cascade=True, **kw)}[method]())

    return run


def label_counts_of(name: str) -> Query:
    def run(spark, d):
        g = graph(spark, d, name)
        return cn.label_counts(g).join(g.vertices, "id").select("label", "key", "dst_label", F.col("n").cast("long").alias("n"))

    return run


def rule_check_market(spark, d):
    g, s = case(spark, d, "F3")
    return cn.rule_check(g, s).select("label", "key", "dst_label", F.col("need").cast("long").alias("need"), "have", "ok")


def qualified_round1_market(spark, d):
    g, s = case(spark, d, "F3")
    return cn.qualified(g, s).select("label", "key", "ok")


def is_community_checks(spark, d):
    """Each community found by one method: its size, the neighbours beyond need that its members have at least, and the members that another method puts elsewhere."""
    g, s = case(spark, d, "F2b")
    c = cut(dt.detect_frontier(g, s).communities, "communities")
    other = dt.detect_sync(g, s).communities.select("id", F.col("community_id").alias("other"))
    arcs = c.join(g.arcs, c["id"] == g.arcs["src"]).join(c.select(F.col("id").alias("dst"), F.col("community_id").alias("c2")), "dst").where("community_id = c2")
    have = arcs.groupBy("id", "dst_label").agg(F.count(F.lit(1)).alias("n"))
    spare = c.join(F.broadcast(s.frame(spark)), c["label"] == F.col("src_label")).join(have, ["id", "dst_label"], "left").groupBy("community_id").agg(F.min(F.coalesce("n", F.lit(0)) - F.col("k")).alias("spare"), F.countDistinct("id").alias("size"))
    else_ = c.join(other, "id", "left").groupBy("community_id").agg(F.sum(F.when(F.col("other") == F.col("community_id"), 0).otherwise(1)).alias("elsewhere"))
    return spare.join(else_, "community_id").select("community_id", "size", "spare", "elsewhere")


def rule_cardinality(spark, d):
    return RULES["F1b"].frame(spark).groupBy(F.col("src_label").alias("label")).agg(F.sum("k").cast("long").alias("card"))


def edge_label_rules_lineitem(spark, d):
    """Orders need two parts, parts two orders, by lines that were returned."""
    li = bd.read(spark, d, "lineitem").select(vertex_id("O", F.col("l_orderkey")).alias("src"), vertex_id("P", F.col("l_partkey")).alias("dst"), F.col("l_returnflag").alias("elabel")).distinct()
    g = TypedGraph(bd.trade(spark, d).vertices, li)
    s = RuleSet([Rule("O", "P", 2, "R", "out"), Rule("P", "O", 2, "R", "in")])
    return cn.edge_label_check(g, s).select("label", "key", "ok")


def detect_empty_market_f(spark, d):
    g, s = case(spark, d, "F3e")
    det = dt.detect_frontier(g, s)
    return det.communities.agg(F.count(F.lit(1)).alias("n")).select(F.lit("total").alias("label"), "n")


def detect_min_size(spark, d):
    g, s = case(spark, d, "F3s")
    det = dt.detect_frontier(g, s)
    n = lambda m: det.where(min_size=m).agg(F.countDistinct("community_id").alias("communities")).select(F.lit(m).cast("long").alias("min_size"), "communities")
    return n(1).unionByName(n(2))


def detect_after_changes(spark, d):
    g, s = case(spark, d, "F4")
    ch = cut(wl.gen_changes(g, 0.02, 7), "changes")
    return dy.update_detection(g, s, dt.detect_frontier(g, s), ch).communities.select("label", KEY().alias("key"))


def _three_batches(g: TypedGraph, share: float, seed: int) -> list[DataFrame]:
    """Three batches, all drawn from the first graph, so that later ones add edges that are there and delete edges that are gone."""
    return [cut(wl.gen_changes(g, share, seed + k), "changes") for k in range(3)]


def detect_after_three_batches(spark, d):
    """Rounds and communities that follow three batches, one after the other."""
    g, s = case(spark, d, "F4")
    found = dt.detect_frontier(g, s)
    found.graph = g
    for ch in _three_batches(g, 0.04, 7):
        found = dy.update_detection(found.graph, s, found, ch)
    return found.rounds.join(found.communities.select("id", "community_id"), "id", "left").select("label", KEY().alias("key"), F.col("r").cast("long").alias("r"), "community_id")


def components_copurchase(spark, d):
    g = graph(spark, d, "co3")
    return components(g.edges).select("component_id", KEY().alias("key"))


def home_of_vertex(spark, d):
    g, s = case(spark, d, "F6")
    q = g.vertices.where(F.col("key") == START["F6"]).select(F.col("id").alias("q"))
    return dt.home(g, s, q).select(KEY("q").alias("q"), KEY().alias("key"))


def round_index_of(name: str) -> Query:
    def run(spark, d):
        g, s = case(spark, d, name)
        return _rounds(ro.round_index(g, s))

    return run


def round_index_violations(spark, d):
    g, s = case(spark, d, "F3")
    return ro.round_violations(g, s, ro.round_index(g, s)).agg(F.count(F.lit(1)).alias("violations"))


def peel_op_counts(spark, d):
    g, s = case(spark, d, "F2b")
    return dt.operation_counts(g, s, ro.round_index(g, s)).select("method", *[F.col(c).cast("long").alias(c) for c in ("rounds", "tests", "notices")])


def _after(op: str) -> Query:
    def run(spark, d):
        g, s = case(spark, d, "F5")
        ch = cut(wl.gen_changes(g, 0.02, 3).where(F.col("op") == op), "changes")
        before = cut(ro.round_index(g, s), "rounds")
        after = dy.update_rounds(g, s, before, ch).select("id", F.col("r").alias("r_after"))
        return before.join(after, "id").select("label", KEY().alias("key"), F.col("r").alias("r_before"), "r_after")

    return run


def _members(g: TypedGraph, s: RuleSet, start: int) -> DataFrame:
    """(query_id, q): all members of the maximal community of the vertex with key start."""
    q = g.vertices.where(F.col("key") == start).select(F.col("id").alias("q"))
    return cut(dt.home(g, s, q).select(KEY().alias("query_id"), F.col("id").alias("q")), "queries")


def drag_sets_f5(spark, d):
    g, s = case(spark, d, "F5")
    q = g.vertices.where(F.col("key") == START["F5"]).select(F.col("key").alias("query_id"), F.col("id").alias("q"))
    return se.drag_sets(g, s, q).select(KEY("v").alias("v"), KEY("member").alias("member"))


def minimality_f5(spark, d):
    g, s = case(spark, d, "F5")
    return se.is_minimal(g, s, _members(g, s, START["F5"])).select(F.col("query_id").alias("q"), "minimal")


def exact_search(name: str, method: str = "exact") -> Query:
    def run(spark, d):
        g, s = case(spark, d, name)
        return se.search_home(g, s, _members(g, s, START[name]), method).select(F.col("query_id").alias("q"), "size", "status", "optimal")

    return run


SEARCH = {
    "greedy": lambda g, s, q: se.search_greedy(g, s, q),
    "local": lambda g, s, q: se.search_local(g, s, q),
    "indexed": lambda g, s, q: se.search_local_indexed(g, s, q),
    "supersteps": lambda g, s, q: se.search_local_indexed(g, s, q, send_below=0, ahead=4),
    "all": lambda g, s, q: se.search_all(g, s).withColumn("query_id", KEY("q")).join(q.select("query_id"), "query_id", "left_semi"),
}


def sized_search(name: str, method: str) -> Query:
    """Sizes of what a method finds for all members of a community; SQL tries all subsets."""

    def run(spark, d):
        g, s = case(spark, d, name)
        return SEARCH[method](g, s, _members(g, s, START[name])).select(F.col("query_id").alias("q"), "size")

    return run


def greedy_large_f6(spark, d):
    """Greedy search the way of communities that no task takes whole: distributed cascades down to the last vertex."""
    g, s = case(spark, d, "F6")
    q = _members(g, s, START["F6"]).where(F.col("query_id").isin(210, 690))
    return se.search_greedy(g, s, q, most=0, batch=16).select(F.col("query_id").alias("q"), "size")


def local_equals_indexed(spark, d):
    g, s = case(spark, d, "F6")
    q = _members(g, s, START["F6"])
    a, b = se.search_local(g, s, q), se.search_local_indexed(g, s, q)
    both = a.select("query_id", F.col("trace").alias("t"), F.col("members").alias("m"), F.col("size").alias("size_local")).join(b, "query_id")
    return both.select(F.col("query_id").alias("q"), "size_local", F.col("size").alias("size_indexed"), F.size(F.array_except("members", "m")).alias("other_members"), F.size(F.array_except("trace", "t")).alias("other_probes"))


def probe_and_home_sizes(spark, d):
    """Vertices probed with and without pruning, the index's rows and bytes, and the size of the whole community, for all members of the searched cases."""
    out = None
    for name in ("F5", "F6", "F7"):
        g, s = case(spark, d, name)
        q = _members(g, s, START[name])
        a, b = se.search_local_indexed(g, s, q), se.search_local_indexed(g, s, q, prune=False)
        sizes = ms.index_size(a).withColumnRenamed("index_rows", "probed").join(b.select("query_id", F.col("probe_size").alias("unpruned")), "query_id")
        one = sizes.select(F.lit(name).alias("case"), F.col("query_id").alias("q"), "probed", "unpruned", "index_bytes", F.lit(q.count()).alias("home"))
        out = one if out is None else out.unionByName(one)
    return out


def _lone(g: TypedGraph, s: RuleSet, n: int) -> DataFrame:
    """The n vertices of least key, by label, that are in no community."""
    r = dt.detect_frontier(g, s).rounds.where("r is not null")
    return cut(r.orderBy(KEY(), "label").limit(n).select(KEY().alias("query_id"), F.col("id").alias("q")), "lone")


def local_empty(spark, d):
    g, s = case(spark, d, "F7")
    return se.search_local_indexed(g, s, _lone(g, s, 5)).select(F.col("query_id").alias("q"), "status")


def candidate_prune_ablation(spark, d):
    """Members of a community, searched with and without pruning of candidates."""
    g, s = case(spark, d, "F6")
    q = _members(g, s, START["F6"])
    a, b = se.search_local_indexed(g, s, q), se.search_local_indexed(g, s, q, prune=False)
    both = a.select("query_id", F.col("size").alias("size_pruned"), F.col("probe_size").alias("p")).join(b, "query_id")
    return both.select(F.col("query_id").alias("q"), "size_pruned", F.col("size").alias("size_unpruned"), F.greatest(F.lit(0), F.col("p") - F.col("probe_size")).alias("more_probes"))


def _triangles(spark, d) -> TypedGraph:
    """The small graph on the communities of case F2b."""
    g, s = case(spark, d, "F2b")
    return g.induced(dt.detect_frontier(g, s).communities)


def min_core_subgraph(spark, d):
    return se.min_core_subgraph(_triangles(spark, d), 2).select(F.col("size").cast("long").alias("size"))


def clique_via_search(spark, d):
    h = _triangles(spark, d).saved()
    out = se.has_clique(h, 2)
    for k in (3, 4):
        out = out.unionByName(se.has_clique(h, k))
    return out.select(F.col("k").cast("long").alias("k"), "has")


def _probes(g: TypedGraph, s: RuleSet, start: int) -> tuple[DataFrame, DataFrame]:
    q = g.vertices.where(F.col("key") == start).select(F.col("key").alias("query_id"), F.col("id").alias("q"))
    return q, dt.home(g, s, q.select("q")).select(F.lit(start).cast("long").alias("query_id"), "id")


def relevant_changes(spark, d):
    g, s = case(spark, d, "F5")
    _, p = _probes(g, s, START["F5"])
    return dy.relevant_changes(wl.gen_changes(g, 0.1, 3), p).select("op", KEY("src").alias("src"), KEY("dst").alias("dst"))


def dynamic_search(way: str) -> Query:
    """Searches of the members of case F5, kept under a batch (or made again on the new graph): status and size."""

    def run(spark, d):
        g, s = case(spark, d, "F5")
        q, below = _members(g, s, START["F5"]), 0 if way == "supersteps" else se.SEND_BELOW
        real = dy.normalised(g, wl.gen_changes(g, 0.1, 3))
        new = dy.with_changes(g, real)
        kept = se.open_searches(new, s, q) if way == "fresh" else se.update_searches(new, s, se.open_searches(g, s, q, below), real, below)
        return kept.select(F.col("query_id").alias("q"), "status", "size")

    return run


def _chain(spark, d) -> tuple[TypedGraph, RuleSet, DataFrame, list[DataFrame]]:
    g, s = case(spark, d, "F7")
    q = cut(g.vertices.where(F.col("label").isin(list(s.concerned)) & (F.pmod("key", F.lit(4)) == 1)).select(F.col("key").alias("query_id"), F.col("id").alias("q")), "queries")
    return g, s, q, _three_batches(g, 0.06, 5)


def dynamic_search_chain(spark, d):
    """Every fourth concerned vertex, in a community or not, kept under three batches: status after each."""
    g, s, q, batches = _chain(spark, d)
    kept, out = se.open_searches(g, s, q), None
    for k, ch in enumerate(batches):
        real = dy.normalised(g, ch)
        g = dy.with_changes(g, real)
        kept = se.update_searches(g, s, kept, real)
        one = kept.select(F.lit(k).cast("long").alias("batch"), F.col("query_id").alias("q"), "status")
        out = one if out is None else out.unionByName(one)
    return out


def stream_search_batches(spark, d):
    """The same batches as a stream of files, one a trigger."""
    import uuid

    from ..streaming.stream import stream_search

    g, s, q, batches = _chain(spark, d)
    base = f"{own_folder(spark)}/batches-{uuid.uuid4().hex}"
    for ch in batches:  # one file each, in order of time
        ch.coalesce(1).write.mode("append").parquet(f"{base}/in")
    stream = spark.readStream.schema("op string, src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    seen: dict = {}
    stream_search(stream, g, s, q, lambda df, i: seen.update({i: cut(df.select(F.col("batch_id").cast("long").alias("batch"), F.col("query_id").alias("q"), "status"), "answers")}), f"{base}/cp").awaitTermination()
    out = None
    for i in sorted(seen):
        out = seen[i] if out is None else out.unionByName(seen[i])
    return out


def _purchases(spark, d) -> DataFrame:
    from ..streaming.stream import user_key_edges

    return user_key_edges(bd.read(spark, d, "events").where("event_type = 'purchase'"))


def sliding_window_edges(spark, d):
    r = dy.window_changes(_purchases(spark, d), 7 * 86_400)
    return r.select("op", KEY("src").alias("a"), KEY("dst").alias("b"), F.unix_micros("ts").alias("us"))


def _drained(stream: DataFrame, tag: str, mode: str = "append") -> DataFrame:
    """All that a bounded stream gives, kept in the shared folder."""
    import uuid

    spark = stream.sparkSession
    base = f"{own_folder(spark)}/stream-{tag}-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").outputMode(mode).option("path", f"{base}/out").option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def stream_equals_batch(spark, d):
    """Hourly activity from a stream with a watermark; windows still open at its end are left out on both sides."""
    from ..streaming.stream import events_stream, windowed_activity

    out = _drained(windowed_activity(events_stream(spark, f"{d.rstrip('/')}/events*.parquet"), "tumbling", late="1 hour"), "activity")
    return out.groupBy("event_type").agg(F.sum("n").cast("long").alias("n"))


def windowed_activity_of(kind: str) -> Query:
    def run(spark, d):
        from ..streaming.stream import windowed_activity

        w = windowed_activity(bd.read(spark, d, "events"), kind, "30 minutes" if kind == "session" else "1 hour")
        return w.select(F.unix_micros("start").alias("start_us"), F.unix_micros("end").alias("end_us"), "event_type", "n")

    return run


def late_rows(spark, d):
    """One event in a hundred comes six hours late."""
    from ..streaming import stream

    e = bd.read(spark, d, "events")
    late = F.pmod(F.col("event_id") * wl.A + wl.B, F.lit(wl.M)) % 100 == 0
    e = e.withColumn("ts", F.when(late, F.col("ts") - F.expr("interval 6 hours")).otherwise(F.col("ts")))
    return stream.late_rows(e, 3_600).select("event_id")


def _truth_graph(spark, d):
    return graph(spark, d, "cof"), cut(wl.truth_groups(spark, d), "truth")


def mine_rules_many(spark, d):
    g, t = _truth_graph(spark, d)
    return mi.mine_rules_many(g, t)


def mine_rules_order(spark, d):
    g, t = _truth_graph(spark, d)
    one = t.where(F.col("group_id") == F.lit(_first_group(t)))
    return mi.mine_rules_many(g, one).select("src_label", "dst_label", "k")


def _first_group(t: DataFrame) -> int:
    return t.agg(F.min("group_id")).first()[0]


#: Rule sets mined for the case study, and how far they are adjusted.
MINED_SETS, COMMUNITIES_WANTED, ADJUSTMENTS = 10, 3, 2


def _mined(spark, d) -> tuple[TypedGraph, DataFrame, list]:
    """The graph, the truth, and (group, rules, communities, adjustments) of the groups of least id: rules are relaxed until they find more than two communities, at most two steps."""
    g, t = _truth_graph(spark, d)
    ids = [r[0] for r in t.select("group_id").distinct().orderBy("group_id").limit(MINED_SETS).collect()]

    def of(i):
        s, found, steps = mi.relax_until(g, mi.mine_rules(g, t.where(F.col("group_id") == i).select("id")), COMMUNITIES_WANTED, ADJUSTMENTS)
        return i, s, cut(found.communities, "communities"), steps

    return g, t, together([lambda i=i: of(i) for i in ids])


def adjusted_rules(spark, d):
    """Adjustments that each mined rule set needs, its sum of k then, and the communities it finds."""
    _, _, sets = _mined(spark, d)
    return spark.createDataFrame([(i, steps, sum(k for *_, k in s.rows()), c.select("community_id").distinct().count()) for i, s, c, steps in sets], "group_id long, steps long, sum_k long, n_communities long")


def relax_rules(spark, d):
    """Steps of relaxing the rules of case F5: their sum of k, and the communities found."""
    g, s = case(spark, d, "F5")
    rows = []
    for step in range(3):
        n = dt.detect_frontier(g, s).communities.select("community_id").distinct().count()
        rows.append((step, sum(k for _, _, k in s.rows()), n))
        s = s.relaxed()
    return spark.createDataFrame(rows, "step long, sum_k long, n_communities long")


def kcore_of(name: str, k: int) -> Query:
    def run(spark, d):
        g = graph(spark, d, name)
        return bl.mindegree_detect(g, k).communities.join(g.vertices.select("id", F.col("label").alias("own")), "id").select(F.col("own").alias("label"), KEY().alias("key"))

    return run


def kcore_all_d(spark, d):
    return bl.core_numbers(graph(spark, d, "co2")).select(KEY().alias("key"), F.col("d").cast("long").alias("d"))


def mindegree_search(spark, d):
    g, s = case(spark, d, "F6")
    return bl.mindegree_search(g, _members(g, s, START["F6"]), 2).select(F.col("query_id").alias("q"), "status")


def ktruss_copurchase2(spark, d):
    return bl.truss_numbers(graph(spark, d, "co2")).select(KEY("src").alias("u"), KEY("dst").alias("v"), F.col("trussness").cast("long").alias("trussness"))


def motif_triangles(spark, d):
    return bl.motif_triangles(graph(spark, d, "co2"))


MOTIF = [("ECONOMY", "LARGE"), ("ECONOMY", "MEDIUM"), ("LARGE", "MEDIUM")]


def motif_cliques(spark, d):
    """Sizes of the largest motif cliques around the members of case F2b: any two of them with different labels are adjacent."""
    g, s = case(spark, d, "F2b")
    q = dt.detect_frontier(g, s).communities.select(F.col("id").alias("q"))
    return bl.motif_cliques(g, MOTIF, q, exact=True).groupBy("q").agg(F.count(F.lit(1)).alias("size")).select(KEY("q").alias("q"), "size")


def label_similarity_pairs(spark, d):
    g = graph(spark, d, "co2")
    return ms.label_similarity(g, g.edges.select(F.col("src").alias("u"), F.col("dst").alias("v"))).select(KEY("u").alias("u"), KEY("v").alias("v"), F.round("sim", 6).alias("sim"))


def community_similarity_rule(spark, d):
    g, s = case(spark, d, "F2a")
    return ms.community_similarity(g, dt.detect_frontier(g, s).communities).select("community_id", "label", F.round("avg_sim", 6).alias("avg_sim"), "pairs")


def community_similarity_mindegree(spark, d):
    g = graph(spark, d, "co2")
    c = bl.mindegree_detect(g, 3).communities.drop("label").join(g.vertices.select("id", "label"), "id")
    return ms.community_similarity(g, c).select("community_id", "label", F.round("avg_sim", 6).alias("avg_sim"), "pairs")


#: Networks and categories whose vertices are compared.
SIMILARITY = {"marketf": ("C", "P", "S"), "cof": ("ECONOMY", "LARGE", "MEDIUM", "SMALL")}


def _category(g: TypedGraph, labels) -> TypedGraph:
    h = g.concerned(labels)
    ids = h.vertices.select("id")
    return TypedGraph(h.vertices, g.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")).saved()


def _mean_similarity(g: TypedGraph, communities: DataFrame, name: str) -> DataFrame:
    """communities: (how, k, community_id, id, label)."""
    m = ms.community_similarity(g, communities, ("how", "k")).groupBy("how", "k", "label").agg((F.sum(F.col("avg_sim") * F.col("pairs")) / F.sum("pairs")).alias("sim"), F.sum("pairs").alias("pairs"))
    return m.select(F.lit(name).alias("network"), "how", "k", "label", F.round("sim", 6).alias("sim"), F.col("pairs").cast("long").alias("pairs"))


def _of(how: str, k: int, communities: DataFrame) -> DataFrame:
    return cut(communities.select(F.lit(how).alias("how"), F.lit(k).cast("long").alias("k"), "community_id", "id", "label"), "communities")


def similarity_by_cardinality(spark, d):
    """Mean similarity of the pairs inside rule communities of equal cardinality k, and inside communities of minimum degree k, for k from 2 to 9 on both networks."""

    def network(name, labels):
        g = graph(spark, d, name)
        h = _category(g, labels)
        rule = lambda k: dt.detect_frontier(g, wl.gen_rules(labels, k, 3, equal=True)).communities
        degree = lambda k: bl.mindegree_detect(h, k).communities.drop("label").join(g.vertices.select("id", "label"), "id")
        found = together([lambda how=how, f=f, k=k: _of(how, k, f(k)) for k in range(2, 10) for how, f in (("rule", rule), ("degree", degree))])
        return _mean_similarity(g, _united(found), name)

    return _united(together([lambda n=n: network(*n) for n in SIMILARITY.items()]))


def similarity_by_search(spark, d):
    """The same inside small communities that indexed search finds around the same vertices for both models: five by hash of those that are in a community of either."""

    def network(name, labels):
        g = graph(spark, d, name)
        h = _category(g, labels)
        one = h.homogenised()
        reads = {"rule": se.Reader(g, wl.gen_rules(labels, 2, 3, equal=True)), "degree": se.Reader(one, RuleSet.core(2))}  # typed degrees are the same for every k

        def of(k):
            s = wl.gen_rules(labels, k, 3, equal=True)
            both = dt.detect_frontier(g, s).communities.select("id").join(bl.mindegree_detect(h, k).communities.select("id"), "id", "left_semi")
            q = cut(wl.pick_query(both.withColumn("key", KEY()), 5, 5), "queries")
            if not q.take(1):
                return []
            out = []
            for how, found in (("rule", se.search_local_indexed(g, s, q, read=reads["rule"])), ("degree", bl.mindegree_search(h, q, k, read=reads["degree"]))):
                c = found.where("status = 'found'").select(F.col("query_id").alias("community_id"), F.explode("members").alias("id")).join(g.vertices.select("id", "label"), "id")
                out.append(_of(how, k, c))
            return out

        found = [c for part in together([lambda k=k: of(k) for k in range(2, 10)]) for c in part]
        return [_mean_similarity(g, _united(found), name)] if found else []

    return _united([one for part in together([lambda n=n: network(*n) for n in SIMILARITY.items()]) for one in part])


def _united(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def sql_table_function(spark, d):
    from ..functions.sql import register, text_of

    g, s = case(spark, d, "F2b")
    register(spark)
    g.concerned(s.concerned).arcs.createOrReplaceTempView("typedcom_arcs")
    return spark.sql(f"SELECT community_id, label, id & {MASK} AS key FROM rule_communities(TABLE(typedcom_arcs) WITH SINGLE PARTITION, '{text_of(s)}')")


def counter_table(spark, d):
    """Size of the counter table of case F3."""
    g, s = case(spark, d, "F3")
    c = ms.counter_cost(g, s)
    return spark.createDataFrame([(c["rows"], c["counter_bytes"])], "rows long, counter_bytes long")


def size_ratio(spark, d):
    """Sizes over the least possible one, by method, for all members of the searched cases."""
    out = []
    for name in ("F5", "F6", "F7"):
        g, s = case(spark, d, name)
        q = _members(g, s, START[name])
        found = _united([f(g, s, q).select("q", "status", "size").withColumn("method", F.lit(n)) for n, f in (("exact", se.search_exact), *((m, SEARCH[m]) for m in ("greedy", "local", "indexed")))])
        out.append(ms.size_ratio(found).select(F.lit(name).alias("case"), "method", KEY("q").alias("q"), F.round("ratio", 6).alias("ratio")))
    return _united(out)


def _found(sets: list) -> DataFrame:
    """(query, found_id, id) of the communities of mined rule sets."""
    return _united([c.select(F.lit(i).alias("query"), F.concat_ws(":", F.lit(str(i)), F.col("community_id")).alias("found_id"), "id") for i, _, c, _ in sets])


def f1_best_mapping(spark, d):
    _, t, sets = _mined(spark, d)
    return ms.f1_best(_found(sets), t).select("found_id", "group_id", F.round("f1", 6).alias("f1"))


def f1_one_to_one(spark, d):
    """The matching itself: no found set and no group twice."""
    _, t, sets = _mined(spark, d)
    return ms.f1_one_to_one(_found(sets), t).select("found_id", "group_id", F.round("f1", 6).alias("f1"))


def _summary(found: DataFrame, t: DataFrame) -> DataFrame:
    by = found.select("found_id", "query").distinct()
    s = ms.f1_summary(ms.f1_best(found, t).join(by, "found_id"), "query")
    return s.select(*[F.round(c, 6).alias(c) if c.endswith("_f1") or c == "mean_groups" else F.col(c).cast("long").alias(c) for c in s.columns])


def f1_summary_detect(spark, d):
    _, t, sets = _mined(spark, d)
    return _summary(_found(sets), t)


def f1_summary_search(spark, d):
    """Small communities from every vertex that is in one, for all mined rule sets."""
    g, t, sets = _mined(spark, d)

    def of(i, s, c):
        q = c.select(F.col("id").alias("query_id"), F.col("id").alias("q"))
        found = se.search_local_indexed(g, s, q).where("status = 'found'")
        return cut(found.select(F.lit(i).alias("query"), F.concat_ws(":", F.lit(str(i)), F.array_join(F.col("members").cast("array<string>"), ",")).alias("found_id"), F.explode("members").alias("id")).distinct(), "found")

    return _summary(_united(together([lambda x=x: of(*x[:3]) for x in sets])), t)


def f1_mindegree(spark, d):
    """Communities of minimum degree d for every d up to the largest core, mapped to the groups."""
    g, t = _truth_graph(spark, d)
    parts = bl.core_components(g, cut(bl.core_numbers(g), "cores"))
    return _summary(_united([c.select(F.lit(k).cast("long").alias("query"), F.concat_ws(":", F.lit(str(k)), F.col("component_id")).alias("found_id"), "id") for k, c in parts]), t)


def gen_rules_cardinality(spark, d):
    """Drawn rule sets: their mean cardinality, wanted and had."""
    rows = []
    for k in range(2, 10):
        s = wl.gen_rules(["ECONOMY", "LARGE", "MEDIUM", "SMALL"], k, seed=11)
        rows += [(k, lab, c) for lab, c in s.cardinality().items()]
    df = spark.createDataFrame(rows, "wanted long, label string, card long")
    return df.groupBy("wanted").agg(F.avg("card").alias("mean_card"), F.count(F.lit(1)).alias("labels"))


def pick_query(spark, d):
    g, s = case(spark, d, "F6")
    core = dt.detect_frontier(g, s).communities.select("id", KEY().alias("key"))
    return wl.pick_query(core, 5, 3).select(F.col("query_id").alias("q"))


def gen_changes_hash(spark, d):
    return wl.gen_changes(graph(spark, d, "cof"), 0.1, 3).select("op", KEY("src").alias("src"), KEY("dst").alias("dst"))


def synthetic_degree_label_hist(spark, d):
    g = bd.synthetic(spark, 2_000, 10, 8)
    deg = g.edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("degree"))
    return g.vertices.join(deg, "id", "left").groupBy("label", F.coalesce("degree", F.lit(0)).alias("degree")).agg(F.count(F.lit(1)).alias("n"))


def vectors_knn_graph(spark, d):
    t = bd.read(spark, d, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    return bd.knn(t, 3).select("u", "v", F.col("rank").cast("long").alias("rank"))


def corpus_graph_degrees(spark, d):
    return cn.label_counts(graph(spark, d, "corpus")).join(graph(spark, d, "corpus").vertices, "id").groupBy("label", "dst_label").agg(F.sum("n").cast("long").alias("n"), F.count(F.lit(1)).alias("vertices"))


def union_graph_label_stats(spark, d):
    out = None
    for name in ("trade", "co2", "marketf", "activity", "corpus", "union"):
        g = graph(spark, d, name)
        one = g.vertices.agg(F.count(F.lit(1)).alias("vertices"), F.countDistinct("label").alias("labels")).crossJoin(g.edges.agg(F.count(F.lit(1)).alias("edges"))).select(F.lit(name).alias("graph"), "vertices", "edges", "labels")
        out = one if out is None else out.unionByName(one)
    return out


def community_report(kind: str) -> Query:
    def run(spark, d):
        g, s = case(spark, d, "F2a")
        c = dt.detect_frontier(g, s).communities
        if kind == "grouping_sets":
            c.createOrReplaceTempView("typedcom_communities")
            return spark.sql("SELECT community_id, label, count(*) AS n FROM typedcom_communities GROUP BY GROUPING SETS ((community_id), (label), ())")
        return getattr(c, kind)("community_id", "label").agg(F.count(F.lit(1)).alias("n"))

    return run


def top_communities(spark, d):
    g, s = case(spark, d, "F2a")
    size = dt.detect_frontier(g, s).communities.groupBy("community_id").agg(F.count(F.lit(1)).alias("size"))
    return size.orderBy(F.desc("size"), "community_id").limit(10)


def _removed(spark, d) -> DataFrame:
    g, s = case(spark, d, "F3")
    return ro.round_index(g, s).where("r is not null").groupBy("r").agg(F.count(F.lit(1)).alias("removed"))  # a row per round


def removed_running_total(spark, d):
    return _removed(spark, d).withColumn("running", F.sum("removed").over(Window.orderBy("r").rowsBetween(Window.unboundedPreceding, 0)))


def round_lag(spark, d):
    return _removed(spark, d).withColumn("change", F.col("removed") - F.lag("removed").over(Window.orderBy("r")))


def community_diff(spark, d):
    """Members of rule communities and of minimum-degree communities: in both, in one only."""
    g, s = case(spark, d, "F3")
    a = dt.detect_frontier(g, s).communities.select("id")
    b = bl.mindegree_detect(g, 14).communities.select("id")
    n = lambda df, what: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(what).alias("part"), "n")
    return n(a.intersect(b), "both").unionByName(n(a.exceptAll(b), "rule only")).unionByName(n(b.exceptAll(a), "degree only"))


#: Days on which communities of customers and parts are taken, from all orders before.
DAYS = ("1997-01-01", "1998-07-01", "2000-01-01")


def membership_asof_orders(spark, d):
    """Each order with its customer's community as of the latest day that is not later than the order; null if the customer was in none, or no day came before."""
    from ..functions.asof import asof

    at = lambda day: F.to_timestamp_ntz(F.lit(f"{day} 00:00:00"))
    parts = []
    for day in DAYS:
        c = dt.detect_frontier(bd.market(spark, d, None, day).saved(), RULES["AS"]).communities.where("label = 'C'").select(KEY().alias("c_custkey"), "community_id")
        parts.append(bd.read(spark, d, "customer").select(F.col("c_custkey").cast("long").alias("c_custkey")).join(c, "c_custkey", "left").select(F.col("c_custkey").alias("o_custkey"), at(day).alias("o_orderdate"), F.lit(day).alias("day"), "community_id"))
    o = bd.read(spark, d, "orders").select("o_orderkey", "o_custkey", F.col("o_orderdate").cast("timestamp_ntz").alias("o_orderdate"))
    return asof(o, _united(parts), "o_custkey", "o_orderdate").select("o_orderkey", F.col("right.day").alias("day"), F.col("right.community_id").alias("community_id"))


def queries() -> dict[str, Query]:
    named: dict[str, Query] = {
        "label_counts_trade": label_counts_of("trade"),
        "label_counts_market": label_counts_of("marketf"),
        "label_counts_copurchase": label_counts_of("co2"),
        "detect_sync_copurchase2": detection("F2b", "sync"),
        "detect_rescan_copurchase2": detection("F2b", "rescan", False),
        "detect_counters_copurchase2": detection("F2b", "counters", False),
        "detect_cascade_copurchase2": detection("F2b", "cascade", False),
        "detect_many_copurchase2": detection("F2a"),
        "detect_trade": detection("F1c"),
        "detect_trade_types": detection("F1b"),
        "detect_market_f": detection("F3"),
        "detect_market_types": detection("F3m"),
        "detect_activity": detection("F4"),
        "detect_orders_parts": detection("W11"),
        "detect_suppliers_nations": detection("W12"),
        "round_index_copurchase2": round_index_of("F2b"),
        "round_index_market_f": round_index_of("F3"),
        "round_index_activity": round_index_of("F4"),
        "round_index_long_cascade": round_index_of("F1a"),
        "round_index_after_inserts": _after("add"),
        "round_index_after_deletions": _after("del"),
        "exact_search_f5": exact_search("F5"),
        "exact_search_f6": exact_search("F6"),
        "exact_search_f7": exact_search("F7"),
        "bruteforce_search_f5": exact_search("F5", "brute"),
        **{f"{m}_search_{c.lower()}": sized_search(c, m) for m, cs in (("greedy", ("F5", "F6", "F7")), ("local", ("F5", "F6", "F7")), ("indexed", ("F5", "F6", "F7")), ("all", ("F6",))) for c in cs},
        **{f"local_supersteps_{c.lower()}": sized_search(c, "supersteps") for c in ("F5", "F6", "F7")},
        "detect_trade_supersteps": detection("F1c", "counters", False),
        "detect_market_supersteps": detection("F3m", "counters", False),
        **{f"dynamic_search_{w}": dynamic_search(w) for w in ("batch", "supersteps", "fresh")},
        "kcore_market": kcore_of("marketf", 14),
        "kcore_copurchase2": kcore_of("co2", 3),
        **{f"windowed_activity_{k}": windowed_activity_of(k) for k in ("tumbling", "sliding", "session")},
        **{f"community_report_{k}": community_report(k) for k in ("cube", "rollup", "grouping_sets")},
    }
    plain = (rule_check_market, qualified_round1_market, is_community_checks, rule_cardinality, edge_label_rules_lineitem, detect_empty_market_f, detect_min_size, detect_after_changes, components_copurchase, home_of_vertex, round_index_violations, peel_op_counts, drag_sets_f5, minimality_f5, greedy_large_f6, local_equals_indexed, probe_and_home_sizes, local_empty, candidate_prune_ablation, min_core_subgraph, clique_via_search, relevant_changes, dynamic_search_chain, stream_search_batches, detect_after_three_batches, sliding_window_edges, stream_equals_batch, late_rows, mine_rules_many, mine_rules_order, relax_rules, adjusted_rules, kcore_all_d, mindegree_search, ktruss_copurchase2, motif_triangles, motif_cliques, label_similarity_pairs, community_similarity_rule, community_similarity_mindegree, similarity_by_cardinality, similarity_by_search, sql_table_function, counter_table, size_ratio, f1_best_mapping, f1_one_to_one, f1_summary_detect, f1_summary_search, f1_mindegree, gen_rules_cardinality, pick_query, gen_changes_hash, synthetic_degree_label_hist, vectors_knn_graph, corpus_graph_degrees, union_graph_label_stats, top_communities, removed_running_total, round_lag, community_diff, membership_asof_orders)
    return named | {f.__name__: f for f in plain}
