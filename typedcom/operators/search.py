"""A small community around each of many query vertices.

Exact and greedy search start from the query's maximal community, found once for all queries; a
community's arcs go to one task per few dozen queries.  Local search reads only what it probes: all
queries advance together in supersteps.  A query is one row with its whole state; a superstep fetches
the neighbourhoods that queries wait for and those of their best candidates, twice as many each
time, by one join with the arcs, and hands them to the states: nothing is searched again or read
twice.  A chain of vertices that can't hold is read link by link, so the last few queries can take many
supersteps; where a few copies of the graph are not too much for the tasks, they end there.  Where
the arcs are few they are sent to all workers instead.

A state that is kept follows changes of the graph: update_searches takes up those queries that watch
an end of a change.
"""

from __future__ import annotations

import json
import math
import pickle
from functools import reduce
from itertools import islice

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TypedGraph
from ..plans.durable import cut, cut_by, drop
from ..plans.remote import grouped_task, task
from ..rules import RuleSet
from . import kernels
from .components import components
from .counts import label_counts
from .detect import counters, detect_frontier, home, notice_arcs

#: Arcs sent to every worker at most (three longs and two labels each: some 20 MB).
SEND_BELOW = 200_000
#: Arcs and vertices that are dealt, over all tasks, to end many searches at once, and queries that a task then takes, at most.
WHOLE_BELOW, WHOLE_QUERIES = 4_000_000, 4_096
#: Vertices of a maximal community that one task takes for exact or greedy search; queries it takes together.
MAX_HOME, TOGETHER = 100_000, 48
#: Neighbourhoods that the queries of a chunk of local search get in a superstep, about.
TOGETHER_ASKED = 16_384
#: Vertices whose cascades a step of a larger community computes together.
BATCH = 256
FOUND = "query_id long, q long, status string, size int, members array<long>, optimal boolean, probe_size int, home_size int"
#: A search that can go on: its answer, the order of its probes, what it watches and waits for, and its state.
KEPT = FOUND + ", trace array<long>, watch array<long>, wait array<long>, state binary"
#: Neighbourhoods that a query fetches ahead: at first, and at most in one superstep.
AHEAD, MOST_AHEAD = 16, 4096


def _graph(pdf: pd.DataFrame, rules, concerned) -> kernels.Graph:
    label = dict(zip(pdf["src"], pdf["src_label"], strict=True))
    adj: dict = {}
    for a, b in pdf.loc[pdf["dst"].notna(), ["src", "dst"]].astype("int64").itertuples(index=False):
        adj.setdefault(int(a), []).append(int(b))
    return kernels.Graph({int(k): v for k, v in label.items()}, adj, rules, concerned)


def _row(query_id, q, status, members, optimal, probe, home_size) -> dict:
    return {"query_id": query_id, "q": q, "status": status, "size": len(members), "members": sorted(members), "optimal": optimal, "probe_size": probe, "home_size": home_size}


def _queries(pdf: pd.DataFrame) -> list[tuple[int, int]]:
    own = pdf[pdf["query_id"].notna()]
    return sorted((int(i), int(q)) for i, q in zip(own["query_id"], own["q"], strict=True))


def in_home(pdf: pd.DataFrame, rules, concerned, method: str, nodes: int, seconds: float, most: int) -> pd.DataFrame:
    """Worker: exact, greedy or brute-force search of some queries in their maximal community."""
    g, rows = _graph(pdf, rules, concerned), []
    r = set(g.label)
    for query_id, q in _queries(pdf):
        if len(r) > most:  # a community of q all the same
            rows.append(_row(query_id, q, "limit", r, False, len(r), len(r)))
        elif method == "greedy":
            rows.append(_row(query_id, q, "found", kernels.greedy(g, r, q), False, len(r), len(r)))
        elif method == "brute":
            rows.append(_row(query_id, q, "found", [], True, len(r), len(r)) | {"size": kernels.brute(g, r, q)})
        else:
            out, proven = kernels.exact(g, r, q, nodes, seconds)
            rows.append(_row(query_id, q, "found", out, proven, len(r), len(r)))
    return pd.DataFrame(rows)


def homes(g: TypedGraph, s: RuleSet, queries: DataFrame) -> DataFrame:
    """Rows (community_id, chunk, query_id, q, src, src_label, dst): queries of a community, TOGETHER at most in a chunk, and for each chunk its members (dst null) and arcs."""
    c = cut(detect_frontier(g, s).communities, "communities")
    at = queries.select("query_id", "q").join(c.select(F.col("id").alias("q"), "community_id"), "q")
    chunks = at.groupBy("community_id").agg(F.ceil(F.count(F.lit(1)) / TOGETHER).cast("int").alias("chunks"))
    at = cut(at.join(chunks, "community_id").withColumn("chunk", F.pmod(F.xxhash64("query_id"), F.col("chunks"))), "asked")
    members = cut(at.select("community_id").distinct().join(c, "community_id").select("community_id", F.col("id").alias("src"), F.col("label").alias("src_label")), "home")
    arcs = g.concerned(s.concerned).arcs.select("src", "dst").join(members, "src").join(members.select("community_id", F.col("src").alias("dst")), ["community_id", "dst"], "left_semi")
    rows = members.withColumn("dst", F.lit(None).cast("long")).unionByName(arcs.select("community_id", "src", "src_label", "dst"))
    rows = rows.join(at.select("community_id", "chunk").distinct(), "community_id").withColumns({"query_id": F.lit(None).cast("long"), "q": F.lit(None).cast("long")})
    asked = at.join(members.select(F.col("src").alias("q"), "src_label"), "q").select("community_id", F.col("q").alias("src"), "src_label", F.lit(None).cast("long").alias("dst"), "chunk", "query_id", "q")
    return rows.unionByName(asked)


def _with_empty(found: DataFrame, queries: DataFrame) -> DataFrame:
    """Queries without any community get a row too."""
    rest = queries.select("query_id", "q").join(found, "query_id", "left_anti")
    none = rest.select("query_id", "q", F.lit("empty").alias("status"), F.lit(0).alias("size"), F.array().cast("array<long>").alias("members"), F.lit(True).alias("optimal"), F.lit(0).alias("probe_size"), F.lit(0).alias("home_size"))
    return found.unionByName(none)


def search_home(g: TypedGraph, s: RuleSet, queries: DataFrame, method: str = "exact", nodes: int = 200_000, seconds: float = math.inf, most: int = MAX_HOME) -> DataFrame:
    """Exact (anytime: optimal says whether proven), greedy or brute search in the maximal community.

    One of more than `most` vertices answers for its queries as a whole, status limit.
    """
    work = homes(g, s, queries)
    found = work.groupBy("community_id", "chunk").applyInPandas(task("typedcom.operators.search:in_home", s.rows(), list(s.concerned), method, nodes, seconds, most), FOUND)
    return _with_empty(cut(found, "found"), queries)


def search_exact(g, s, queries, nodes: int = 200_000, seconds: float = math.inf, most: int = MAX_HOME) -> DataFrame:
    return search_home(g, s, queries, "exact", nodes, seconds, most)


def search_greedy(g, s, queries, most: int = MAX_HOME, batch: int = BATCH) -> DataFrame:
    """Greedy search; maximal communities of more than `most` vertices are shrunk by distributed steps first."""
    found = search_home(g, s, queries, "greedy", most=most)
    large = [(r["query_id"], r["q"], r["home_size"]) for r in found.where("status = 'limit'").select("query_id", "q", "home_size").collect()]  # a query each
    for query_id, q, size in large:
        own = queries.sparkSession.createDataFrame([(query_id, q)], "query_id long, q long")
        left, done = _shrunk(g, s, q, most, batch)
        if done:
            row = left.agg(F.count(F.lit(1)).cast("int").alias("size"), F.sort_array(F.collect_list("id")).alias("members"))
            one = row.select(F.lit(query_id).alias("query_id"), F.lit(q).alias("q"), F.lit("found").alias("status"), "size", "members", F.lit(False).alias("optimal"), F.lit(size).alias("probe_size"), F.lit(size).alias("home_size"))
        else:
            one = search_home(g.induced(left), s, own, "greedy", most=most).withColumns({"probe_size": F.lit(size), "home_size": F.lit(size)})
        found = found.where(F.col("query_id") != query_id).unionByName(cut(one, "found"))
    return found


def cascades(g: TypedGraph, s: RuleSet, starts: DataFrame) -> DataFrame:
    """(v, id): for each vertex v of starts, what leaves the graph with it until all rules hold again; all cascades advance together.

    g must be a graph whose vertices all hold.  What a cascade cuts off from a query vertex is not in it.
    """
    base = cut(counters(g, s).select("id", "label", "slack"), "state")
    back = notice_arcs(g.concerned(s.concerned), s)
    fell = cut(starts.select(F.col("id").alias("v"), "id").distinct(), "fell")
    gone, told = [fell], []
    while fell.take(1):
        new = fell.select("v", F.col("id").alias("from")).join(back, "from").groupBy("v", F.col("to").alias("id"), "what").agg(F.count(F.lit(1)).cast("int").alias("n"))
        told.append(cut(new, "told"))
        mine = reduce(DataFrame.unionByName, told).groupBy("v", "id", "what").agg(F.sum("n").cast("int").alias("n")).groupBy("v", "id").agg(F.map_from_entries(F.collect_list(F.struct("what", "n"))).alias("told"))
        hit = told[-1].select("v", "id").distinct()
        short = F.exists("slack", lambda x: x["s"] - F.coalesce(F.col("told")[x["dst"]], F.lit(0)) < 0)
        before = reduce(DataFrame.unionByName, gone)
        fell = cut(mine.join(hit, ["v", "id"], "left_semi").join(base, "id").where(short).select("v", "id").join(before, ["v", "id"], "left_anti"), "fell")
        gone.append(fell)
    out = cut(reduce(DataFrame.unionByName, gone), "cascades")
    for t in (*gone, *told, base):
        drop(t)
    return out


def _shrunk(g: TypedGraph, s: RuleSet, q: int, most: int, batch: int) -> tuple[DataFrame, bool]:
    """Members of a community of q inside its maximal one, and whether no vertex can leave it: `batch` vertices a step try to go, the largest cascade without q does, until `most` vertices are left."""
    own = g.vertices.where(F.col("id") == q).select(F.col("id").alias("q"))
    left, step = cut(home(g, s, own).select("id"), "left"), 0
    while left.count() > most:
        sub = g.concerned(s.concerned).induced(left)
        sub = TypedGraph(cut(sub.vertices, "vertices"), cut(sub.edges, "edges"))
        sub.arcs = cut(sub.arcs, "arcs")
        order, tried = F.xxhash64("id", F.lit(step)), left.where(F.col("id") != q).limit(0)
        while True:  # ends: every turn tries vertices that have not been tried on this community
            some = cut(left.where(F.col("id") != q).join(tried, "id", "left_anti").orderBy(order, "id").limit(batch), "some")
            if not some.take(1):
                return left, True
            all_ = cascades(sub, s, some)
            free = all_.join(all_.where(F.col("id") == q).select("v"), "v", "left_anti")
            best = free.groupBy("v").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "v").first()
            if best is not None:
                break
            tried = cut(tried.unionByName(some), "tried")
        keep = left.join(free.where(F.col("v") == best["v"]).select("id"), "id", "left_anti")
        comp = components(sub.edges.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi"))
        mine = comp.where(F.col("id") == q).select("component_id")
        left, step = cut(comp.join(mine, "component_id", "left_semi").select("id").unionByName(own.select(F.col("q").alias("id"))).distinct(), "left"), step + 1
    return left, False


def search_bruteforce(g, s, queries) -> DataFrame:
    """For maximal communities of up to about 20 vertices."""
    return search_home(g, s, queries, "brute")


def drag_rows(pdf: pd.DataFrame, rules, concerned) -> pd.DataFrame:
    """Worker: all drag sets of one maximal community, for some queries."""
    g = _graph(pdf, rules, concerned)
    rows = [(query_id, q, v, m) for query_id, q in _queries(pdf) for v, d in kernels.drags(g, set(g.label), q).items() for m in sorted(d)]
    return pd.DataFrame(rows, columns=["query_id", "q", "v", "member"])


def drag_sets(g: TypedGraph, s: RuleSet, queries: DataFrame) -> DataFrame:
    """(query_id, q, v, member): what leaves the maximal community of q together with v."""
    return homes(g, s, queries).groupBy("community_id", "chunk").applyInPandas(task("typedcom.operators.search:drag_rows", s.rows(), list(s.concerned)), "query_id long, q long, v long, member long")


def is_minimal(g: TypedGraph, s: RuleSet, queries: DataFrame) -> DataFrame:
    """(query_id, q, minimal): whether the maximal community of q is a minimal one: every drag set contains q."""
    d = drag_sets(g, s, queries).groupBy("query_id", "q", "v").agg(F.bool_or(F.col("member") == F.col("q")).alias("has"))
    return d.groupBy("query_id", "q").agg(F.bool_and("has").alias("minimal"))


# local search


class Missing(Exception):
    """The neighbourhood of a vertex has not been fetched yet."""


def _kept(se: kernels.Search, query_id: int, opts: dict, wait=(), extra: dict | None = None) -> dict:
    """A row of KEPT; extra is what the search knows of the graph, where that is not sent to all workers."""
    members = se.answer(opts["shrink"]) if se.status == "found" else set()
    row = _row(query_id, se.q, se.status, members, False, len(se.rounds), 0)
    return row | {"trace": se.order, "watch": se.watched() if se.status != "open" else [], "wait": list(wait), "state": pickle.dumps((se.kept(), extra or {}))}


def _rows(rows: list[dict]) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=[x.split()[0] for x in KEPT.split(", ")])


def _edges(changes) -> tuple[list, list]:
    return [(a, b) for op, a, b in changes if op == "add"], [(a, b) for op, a, b in changes if op == "del"]


def local_rows(batches, graph, rules, concerned, opts: dict, changes=None):
    """Worker: queries of a batch on a graph that every worker has; kept ones (column state) go on after the changes."""
    g, at = None, {}  # at: changes by their first end
    for pdf in batches:
        if g is None:
            label, src, dst = graph.value
            adj: dict = {}
            for a, b in zip(src.tolist(), dst.tolist(), strict=True):
                adj.setdefault(a, []).append(b)
            g = kernels.Graph(label, adj, rules, concerned)
            for c in changes or ():
                if c[1] in g.label and c[2] in g.label:
                    at.setdefault(c[1], []).append(c)
        rows = []
        for k, (i, q) in enumerate(zip(pdf["query_id"], pdf["q"], strict=True)):
            kept = pickle.loads(pdf["state"].iloc[k])[0] if "state" in pdf else None
            se = kernels.Search(g, int(q), opts["indexed"], opts["prune"], opts["mode"], kept=kept)
            if kept is not None:
                se.change(*_edges([c for v in se.rounds for c in at.get(v, ())]))  # others have an end outside
            se.run(opts["max_probe"])
            rows.append(_kept(se, int(i), opts))
            if len(rows) == TOGETHER:
                yield _rows(rows)
                rows = []
        yield _rows(rows)


def advance(data, rules, concerned, opts: dict, changed: bool = False) -> pd.DataFrame:
    """Worker: the queries of a chunk take up their states, get what was fetched for them (src, dst, dst_label, counts; src null for the query itself), and go on until they end or wait.

    changed: what was fetched replaces all that is known, and rows with an op are the changes.
    """
    _, left, right = data
    order = np.argsort(right["asker"].to_numpy(), kind="stable")
    askers = right["asker"].to_numpy()[order]
    right, read = right.take(order), {}
    columns = [right[c] for c in ("src", "dst", "dst_label", "counts", "op")]
    rows = []
    for query_id, q, held in zip(left["query_id"], left["q"], left["state"], strict=True):
        own = slice(*np.searchsorted(askers, [query_id, query_id + 1]))
        rows.append(_advanced(int(query_id), int(q), held, zip(*(c.iloc[own] for c in columns), strict=True), read, rules, concerned, opts, changed))
    return _rows(rows)


def _advanced(query_id: int, q: int, held, fetched, read: dict, rules, concerned, opts: dict, changed: bool) -> dict:
    """One query of a chunk; read: counts by their text, which many rows share."""
    kept, known = pickle.loads(held) if held is not None else (None, {})
    if changed:
        known = {"step": 0}
    adj, label, full = (known.setdefault(k, {}) for k in ("adj", "label", "full"))
    changes = []
    for a, b, x, c, op in fetched:
        if op is not None and not pd.isna(op):
            changes.append((op, int(a), int(b)))
            continue
        if not pd.isna(b):
            if isinstance(c, str) and c not in read:
                read[c] = json.loads(c)
            label[int(b)], full[int(b)] = x, read[c] if isinstance(c, str) else {}
        if not pd.isna(a):
            own = adj.setdefault(int(a), [])
            if not pd.isna(b):
                own.append(int(b))
    for own in adj.values():
        own.sort()
    g = kernels.Graph(label, {}, rules, concerned)
    g.adj = adj

    def fetch(v):
        if v not in adj:
            raise Missing(v)
        return adj[v]

    se = kernels.Search(g, q, opts["indexed"], opts["prune"], opts["mode"], fetch, lambda v: full[v], kept)
    wait = []
    try:
        if changed:
            se.change(*_edges(changes))
        se.run(opts["max_probe"])
    except Missing as e:
        n = min(opts["ahead"] << known.get("step", 0), MOST_AHEAD)
        known["step"] = known.get("step", 0) + 1
        first = [e.args[0], *(v for v in se.pending if v not in adj)]
        ranked = sorted(se.candidates(), key=lambda v: (-se.links[v] / max(se.dist[v], 1), v))
        # who can't hold is read as soon as a candidate beside it is added
        lost = (u for v in ranked if v in adj for u in adj[v] if u not in adj and u not in se.dead and any(full[u].get(d, 0) < k for d, k in g.need[label[u]]))
        wait = list(dict.fromkeys([*first, *[v for v in ranked if v not in adj][:n], *islice(dict.fromkeys(lost) if se.prune else (), n)]))
    return _kept(se, query_id, opts, wait, known if wait else {})


class Near(dict):
    """Neighbours of vertices, taken from sorted arcs when they are first asked for."""

    def __init__(self, src: np.ndarray, dst: np.ndarray):
        order = np.lexsort((dst, src))
        self.src, self.dst = src[order], dst[order]

    def __missing__(self, v):
        first, end = np.searchsorted(self.src, [v, v + 1])
        self[v] = self.dst[first:end].tolist()
        return self[v]

    def get(self, v, default=None):
        return self[v]


def whole_rows(data, labels: list, rules, concerned, opts: dict) -> pd.DataFrame:
    """Worker: the queries of a chunk, to their end, on all arcs (code -1) and vertices (code of the label); adds and dels are the changes of kept ones."""
    _, left, right = data
    rows = []
    if len(left):
        src, dst, code = (right[c].to_numpy(np.int64) for c in ("src", "dst", "code"))
        own = code >= 0
        g = kernels.Graph({v: labels[c] for v, c in zip(src[own].tolist(), code[own].tolist(), strict=True)}, {}, rules, concerned)
        g.adj = Near(src[~own], dst[~own])
        for query_id, q, held, adds, dels in zip(left["query_id"], left["q"], left["state"], left["adds"], left["dels"], strict=True):
            kept = pickle.loads(held)[0] if held is not None else None
            se = kernels.Search(g, int(q), opts["indexed"], opts["prune"], opts["mode"], kept=kept)
            if adds is not None:
                se.change(*([(int(a), int(b)) for a, b in x] for x in (adds, dels)))
            se.run(opts["max_probe"])
            rows.append(_kept(se, int(query_id), opts))
    return _rows(rows)


def _size(c: TypedGraph) -> int:
    """Arcs and vertices, counted up to WHOLE_BELOW."""
    return sum(x.limit(WHOLE_BELOW + 1).count() for x in (c.arcs, c.vertices))


def _tasks(df: DataFrame, size: int, queries: int) -> int:
    """Tasks that can each take the whole graph and its share of the queries; 0 if that is too much."""
    tasks = min(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), math.ceil(queries / TOGETHER), WHOLE_BELOW // max(size, 1))
    return tasks if queries <= tasks * WHOLE_QUERIES else 0


def _whole(c: TypedGraph, s: RuleSet, state: DataFrame, opts: dict, tasks: int, touched: DataFrame | None = None) -> DataFrame:
    """KEPT of all queries of state (query_id, q, state), each task with all of the graph; touched(query_id, op, src, dst): the changes of kept ones."""
    none = F.lit(None).cast("array<array<long>>")
    state = state.select("query_id", "q", "state")
    if touched is None:
        state = state.withColumns({"adds": none, "dels": none})
    else:
        ends = lambda op: F.collect_list(F.when(F.col("op") == op, F.array("src", "dst"))).alias(f"{op}s")
        state = state.join(touched.groupBy("query_id").agg(ends("add"), ends("del")), "query_id")
    labels = sorted(s.concerned)
    code = F.array_position(F.array(*[F.lit(x) for x in labels]), F.col("label")).cast("long") - 1
    graph = c.arcs.select("src", "dst", F.lit(-1).cast("long").alias("code")).unionByName(c.vertices.select(F.col("id").alias("src"), F.lit(-1).cast("long").alias("dst"), code.alias("code")))
    left = state.withColumn("chunk", F.pmod(F.xxhash64("query_id"), F.lit(tasks))).repartition(tasks, "chunk")
    right = graph.withColumn("chunk", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(tasks - 1).cast("long")))).repartition(tasks, "chunk")
    run = grouped_task("typedcom.operators.search:whole_rows", labels, s.rows(), list(s.concerned), opts)
    return left.groupBy("chunk").cogroup(right.groupBy("chunk")).applyInPandas(run, KEPT)


class Reader:
    """Neighbourhoods with labels and typed degrees, by one join per superstep; typed degrees are in buckets of id."""

    def __init__(self, g: TypedGraph, s: RuleSet):
        self.c = g.concerned(s.concerned)
        counts = label_counts(self.c).groupBy("id").agg(F.to_json(F.map_from_entries(F.collect_list(F.struct("dst_label", "n")))).alias("counts"))
        self.counts = cut_by(counts.withColumnRenamed("id", "dst"), "dst", "counts")

    def _detailed(self, rows: DataFrame) -> DataFrame:
        return rows.join(self.counts, "dst", "left").select("query_id", "src", "dst", "dst_label", "counts", F.lit(None).cast("string").alias("op"))

    def own(self, queries: DataFrame) -> DataFrame:
        """A row for each query vertex, or other q of a query, that is in the graph."""
        v = self.c.vertices.select(F.col("id").alias("dst"), F.col("label").alias("dst_label"))
        return self._detailed(queries.select("query_id", F.col("q").alias("dst"), F.lit(None).cast("long").alias("src")).join(v, "dst"))

    def near(self, want: DataFrame) -> DataFrame:
        """A row for each neighbour of (query_id, src); one with dst null for a vertex without any."""
        return self._detailed(want.join(self.c.arcs.select("src", "dst", "dst_label"), "src", "left"))


def _dealt(df: DataFrame, key: str, chunks: int) -> DataFrame:
    """Rows of a query in one chunk; chunks over as many tasks as a shuffle has, however few bytes they are, as the work is in the searches."""
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.withColumn("chunk", F.pmod(F.xxhash64(key), F.lit(chunks))).repartition(min(parts, chunks), "chunk")


def _supersteps(read: Reader, s: RuleSet, state: DataFrame, fetched: DataFrame, opts: dict, changed: bool = False, size: int = 0) -> DataFrame:
    """size: of the graph, if searches may end on all of it once few are open."""
    done, first, chunks = [], changed, max(1, math.ceil(state.count() / TOGETHER))
    while True:
        run = grouped_task("typedcom.operators.search:advance", s.rows(), list(s.concerned), opts, first)
        left, right = _dealt(state, "query_id", chunks), _dealt(fetched.withColumnRenamed("query_id", "asker"), "asker", chunks)
        step = cut(left.groupBy("chunk").cogroup(right.groupBy("chunk")).applyInPandas(run, KEPT), "step")
        done.append(step.where("status <> 'open'"))
        state, first = step.where("status = 'open'"), False
        open_, asked = state.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("wait")), F.lit(0))).first()
        if not open_:
            break
        if size and (tasks := _tasks(state, size, open_)):
            done.append(cut(_whole(read.c, s, state, opts, tasks), "step"))
            break
        chunks = max(math.ceil(open_ / TOGETHER), min(open_, math.ceil(asked / TOGETHER_ASKED)))
        fetched = read.near(state.select("query_id", F.explode("wait").alias("src")))
    out = cut(reduce(DataFrame.unionByName, done), "kept")
    for d in done:
        drop(d)
    return out


def _sent(c: TypedGraph, queries: DataFrame, send_below: int):
    """The concerned arcs as a broadcast of a checked size, or None."""
    if not send_below or c.arcs.limit(send_below + 1).count() > send_below:
        return None
    arcs = c.arcs.select("src", "dst").toPandas()  # checked size
    label = {r["id"]: r["label"] for r in c.vertices.select("id", "label").join(c.arcs.select(F.col("src").alias("id")).distinct().unionByName(queries.select(F.col("q").alias("id"))).distinct(), "id", "left_semi").collect()}
    return queries.sparkSession.sparkContext.broadcast((label, arcs["src"].to_numpy(np.int64), arcs["dst"].to_numpy(np.int64)))


def _spread(queries: DataFrame) -> DataFrame:
    """Queries over as many tasks as a shuffle has, TOGETHER in a task at least: they are small rows with much work."""
    parts = int(queries.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    few = queries.select("query_id").limit(parts * TOGETHER).count()
    return queries.repartition(max(1, math.ceil(few / TOGETHER)), "query_id")


def _options(indexed: bool = True, prune: bool = True, shrink: str = "greedy", mode: str = "literal", max_probe: int | None = None, ahead: int = AHEAD) -> dict:
    return {"indexed": indexed, "prune": prune, "shrink": shrink, "mode": mode, "max_probe": max_probe, "ahead": max(1, ahead)}


def open_searches(g: TypedGraph, s: RuleSet, queries: DataFrame, send_below: int = SEND_BELOW, read: Reader | None = None, **options) -> DataFrame:
    """KEPT of each query: local searches whose states follow changes.  read: a reader of this graph with the same concerned labels, which others use too."""
    opts = _options(**options)
    queries = queries.select("query_id", "q")
    sent = _sent(g.concerned(s.concerned), queries, send_below)
    if sent is not None:
        return cut(_spread(queries).mapInPandas(task("typedcom.operators.search:local_rows", sent, s.rows(), list(s.concerned), opts), KEPT), "kept")
    state = cut(queries.withColumn("state", F.lit(None).cast("binary")), "queries")
    size = _size(g.concerned(s.concerned)) if send_below else 0
    if size and (tasks := _tasks(state, size, state.count())):
        return cut(_whole(g.concerned(s.concerned), s, state, opts, tasks), "kept")
    own = read or Reader(g, s)
    out = _supersteps(own, s, state, own.own(state), opts, size=size)
    if read is None:
        drop(own.counts)
    return out


def update_searches(g: TypedGraph, s: RuleSet, kept: DataFrame, changes: DataFrame, send_below: int = SEND_BELOW, **options) -> DataFrame:
    """KEPT after a batch; g is the new graph, changes (op, src, dst) are edges that were not there or were there.

    Queries that watch no end of a change keep their rows; the others read the neighbourhoods of
    their probed vertices anew, bring their rounds up to date and expand where that leaves them open.
    """
    opts = _options(**options)
    columns = [x.split()[0] for x in KEPT.split(", ")]
    touched = kept.select("query_id", F.explode("watch").alias("id")).join(changes.select("op", "src", "dst", F.explode(F.array("src", "dst")).alias("id")), "id").select("query_id", "op", "src", "dst").distinct()
    touched = cut(touched, "touched")
    hit = touched.select("query_id").distinct()
    same, again = kept.join(hit, "query_id", "left_anti").select(*columns), kept.join(hit, "query_id", "left_semi")
    known = again.select("query_id", F.explode(F.array_union("trace", F.array("q"))).alias("q"))  # a probed vertex may have lost all its edges
    sent = _sent(g.concerned(s.concerned), known.select("q"), send_below)
    if sent is not None and (few := changes.limit(SEND_BELOW + 1).count()) <= SEND_BELOW:
        rows = [(r["op"], r["src"], r["dst"]) for r in changes.collect()] if few else []  # checked size
        new = _spread(again.select("query_id", "q", "state")).mapInPandas(task("typedcom.operators.search:local_rows", sent, s.rows(), list(s.concerned), opts, rows), KEPT)
        return cut(same.unionByName(new), "kept")
    state = cut(again.select("query_id", "q", "state", F.col("trace").alias("probed")), "again")
    size = _size(g.concerned(s.concerned)) if send_below else 0
    if size and (tasks := _tasks(state, size, state.count())):
        return cut(same.unionByName(_whole(g.concerned(s.concerned), s, state, opts, tasks, touched)), "kept")
    read = Reader(g, s)
    ends = touched.select("query_id", "src", "dst", F.lit(None).cast("string").alias("dst_label"), F.lit(None).cast("string").alias("counts"), "op")
    fetched = read.own(cut(known, "known")).unionByName(read.near(state.select("query_id", F.explode("probed").alias("src")))).unionByName(ends)
    out = cut(same.unionByName(_supersteps(read, s, state.drop("probed"), fetched, opts, True, size)), "kept")
    drop(read.counts)
    return out


def search_local(g: TypedGraph, s: RuleSet, queries: DataFrame, indexed: bool = False, send_below: int = SEND_BELOW, read: Reader | None = None, **options) -> DataFrame:
    """Local expansion: FOUND and trace, the order in which vertices were probed.  Ties go to the smallest id.

    max_probe (none by default): a search that has probed so many vertices answers with the maximal
    community of its query, status limit.  ahead: neighbourhoods fetched ahead at first; it changes
    cost, not results.
    """
    names = [x.split()[0] for x in FOUND.split(", ")] + ["trace"]
    out = open_searches(g, s, queries, send_below, read, indexed=indexed, **options).select(*names)
    if options.get("max_probe") is None:
        return out
    whole = home(g, s, queries).groupBy("q").agg(F.sort_array(F.collect_list("id")).alias("whole"))
    return out.join(whole, "q", "left").withColumn("members", F.when(F.col("status") == "limit", F.coalesce("whole", F.array().cast("array<long>"))).otherwise(F.col("members"))).withColumn("size", F.size("members")).select(*names)


def search_local_indexed(g, s, queries, **kw) -> DataFrame:
    """Local search whose probed set keeps a removal-round index instead of being peeled again."""
    return search_local(g, s, queries, indexed=True, **kw)


def search_all(g: TypedGraph, s: RuleSet, **kw) -> DataFrame:
    """Search from every vertex that is in some community."""
    core = detect_frontier(g, s).communities
    return search_local_indexed(g, s, core.select(F.col("id").alias("query_id"), F.col("id").alias("q")), **kw)


def min_core_subgraph(g: TypedGraph, d: int, **kw) -> DataFrame:
    """A smallest subgraph of minimum degree d: exact search from every core vertex, then the least; null unless all are proven.

    Searches end by their count of nodes, never by the clock.
    """
    h, s = g.homogenised(), RuleSet.core(d)
    core = detect_frontier(h, s).communities
    found = search_exact(h, s, core.select(F.col("id").alias("query_id"), F.col("id").alias("q")), **kw)
    least = found.where("status <> 'empty'").agg(F.bool_and("optimal").alias("proven"), F.min("size").alias("size"), F.min_by("members", F.struct("size", "q")).alias("members"))
    return least.select(F.when(F.col("proven"), F.col("size")).alias("size"), F.when(F.col("proven"), F.col("members")).alias("members"))


def clique_graph(g: TypedGraph) -> tuple[TypedGraph, int]:
    """The graph under one label with an apex joined to all."""
    v, apex = g.vertices, 1 << 60
    spark = v.sparkSession
    vs = v.select("id", F.lit("a").alias("label"), "key").unionByName(spark.createDataFrame([(apex, "b", 0)], "id long, label string, key long"))
    return TypedGraph(vs, g.edges.select("src", "dst").unionByName(v.select(F.col("id").alias("src"), F.lit(apex).alias("dst")))), apex


def has_clique(g: TypedGraph, k: int, **kw) -> DataFrame:
    """One row (k, has): whether g has a k-clique, by a search for k + 1 vertices around the apex; null if it ends without a proof.

    The search ends by its count of nodes, never by the clock.
    """
    h, apex = clique_graph(g)
    s = RuleSet.of(f"b>a {k}" + (f", a>a {k - 1}" if k > 1 else ""))
    q = g.vertices.sparkSession.createDataFrame([(0, apex)], "query_id long, q long")
    yes = (F.col("status") == "found") & (F.col("size") == k + 1)
    return search_exact(h, s, q, **kw).select(F.lit(k).alias("k"), F.when(yes | F.col("optimal"), yes).alias("has"))
