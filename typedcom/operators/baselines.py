"""Models to compare with: minimum degree, k-truss, typed motifs."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TypedGraph
from ..plans.durable import cut, cut_by, drop
from ..plans.remote import task
from ..rules import RuleSet
from . import kernels
from .components import components
from .detect import FINISH_BELOW, Detection, detect_frontier
from .search import search_local_indexed


def mindegree_detect(g: TypedGraph, d: int, **kw) -> Detection:
    """Communities of minimum degree d, labels ignored."""
    return detect_frontier(g.homogenised(), RuleSet.core(d), **kw)


def core_rows(pdf, least: int):
    """Worker: core numbers of what is left of a graph, of vertices whose own are at least `least`; dst -1 for a vertex without arcs."""
    import pandas as pd

    ids, core = kernels.core_arrays(pdf["src"].to_numpy(np.int64), pdf["dst"].to_numpy(np.int64))
    return pd.DataFrame({"id": ids, "d": np.maximum(core, least).astype(np.int32)})


def core_numbers(g: TypedGraph, finish_below: int = FINISH_BELOW) -> DataFrame:
    """(id, d): the largest d whose minimum-degree core holds the vertex.

    One peel for all d: who has at most d neighbours left falls with number d, and d rises once nobody
    does.  Arcs stay where they lie; the table of standing vertices and their degrees is written every
    round.  When vertices and arcs that are left are few (finish_below, both known), one task ends it.
    """
    arcs = g.arcs.select("src", "dst")
    arcs = arcs if g.by_src else cut_by(arcs, "src", "arcs")
    degree = arcs.groupBy("src").agg(F.count(F.lit(1)).alias("n")).withColumnRenamed("src", "id")
    state = cut(g.vertices.select("id").join(degree, "id", "left").select("id", F.coalesce("n", F.lit(0)).cast("long").alias("n")), "state")
    out, d = [], 0
    while True:  # ends: every round some vertex falls
        stand, live, low = state.agg(F.count(F.lit(1)), F.coalesce(F.sum("n"), F.lit(0)), F.min("n")).first()
        if not stand:
            break
        d = max(d, low)
        if finish_below and stand <= finish_below and live <= finish_below:
            left = arcs.join(state.select(F.col("id").alias("src")), "src", "left_semi").join(state.select(F.col("id").alias("dst")), "dst", "left_semi")
            rows = left.select("src", "dst").unionByName(state.select(F.col("id").alias("src"), F.lit(-1).cast("long").alias("dst")))
            out.append(cut(rows.groupBy(F.lit(0).alias("one")).applyInPandas(task("typedcom.operators.baselines:core_rows", d), "id long, d int"), "cores"))
            break
        fell = cut(state.where(F.col("n") <= d).select("id"), "fell")
        out.append(fell.withColumn("d", F.lit(d).cast("int")))
        told = arcs.join(fell.withColumnRenamed("id", "src"), "src", "left_semi").groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("lost"))
        new = cut(state.where(F.col("n") > d).join(told, "id", "left").select("id", (F.col("n") - F.coalesce("lost", F.lit(0))).alias("n")), "state")
        drop(state)
        state = new
    return reduce(DataFrame.unionByName, out, g.vertices.limit(0).select("id", F.lit(0).alias("d")))


def core_components(g: TypedGraph, cores: DataFrame, small: int = FINISH_BELOW) -> list[tuple[int, DataFrame]]:
    """(k, (component_id, id)) for k from the largest core number down to 1: the components of the core of minimum degree k.

    Cores are nested, so the components of a core are those of the next one, joined by the edges whose
    lesser end has number k: an edge is read in one core only.  small: edges up to which one task joins them.
    """
    number = lambda c: cores.select(F.col("id").alias(c), F.col("d").alias(f"d_{c}"))
    e = g.edges.select("src", "dst").join(number("src"), "src").join(number("dst"), "dst")
    e = cut(e.select("src", "dst", F.least("d_src", "d_dst").cast("int").alias("k")), "edges")
    out, before = [], None
    for k in range(cores.agg(F.coalesce(F.max("d"), F.lit(0))).first()[0], 0, -1):
        now = e.where(F.col("k") == k).select("src", "dst")
        for c in ("src", "dst") if before is not None else ():
            now = now.join(before.select(F.col("id").alias(c), "component_id"), c, "left").withColumn(c, F.coalesce("component_id", c)).drop("component_id")
        now = cut(now.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).where("a <> b").distinct(), "level")
        if now.limit(small + 1).count() <= small:
            met = now.groupBy(F.lit(0).alias("one")).applyInPandas(task("typedcom.operators.detect:small_components"), "id long, component_id long")
        else:
            met = components(now, "a", "b")
        met = cut(met.select("id", "component_id"), "met")
        if before is None:
            found = met.select("component_id", "id")
        else:  # who was in a component goes where its least member goes
            moved = before.join(met.select(F.col("id").alias("component_id"), F.col("component_id").alias("to")), "component_id", "left").select(F.coalesce("to", "component_id").alias("component_id"), "id")
            found = moved.unionByName(met.join(before, "id", "left_anti").select("component_id", "id"))
        before = cut(found, "found")
        drop(now)
        drop(met)
        out.append((k, before))
    return out


def mindegree_search(g: TypedGraph, queries: DataFrame, k: int, labels=None, **kw) -> DataFrame:
    """A small community of minimum degree k around each query, optionally among some labels."""
    return search_local_indexed((g.concerned(labels) if labels else g).homogenised(), RuleSet.core(k), queries, **kw)


def triangles(edges: DataFrame) -> DataFrame:
    """(a, b, c) with a < b < c.  Wedges start from the end of smaller degree, which bounds them by E^1.5."""
    deg = edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("deg"))
    e = edges.join(deg.select(F.col("id").alias("src"), F.col("deg").alias("ds")), "src").join(deg.select(F.col("id").alias("dst"), F.col("deg").alias("dd")), "dst")
    lower = (F.col("ds") < F.col("dd")) | ((F.col("ds") == F.col("dd")) & (F.col("src") < F.col("dst")))
    out = e.select(F.when(lower, F.col("src")).otherwise(F.col("dst")).alias("low"), F.when(lower, F.col("dst")).otherwise(F.col("src")).alias("high"))
    wedge = out.alias("p").join(out.alias("q"), F.col("p.low") == F.col("q.low")).where("p.high < q.high").select(F.col("p.low").alias("x"), F.col("p.high").alias("y"), F.col("q.high").alias("z"))
    t = wedge.join(edges, (F.col("y") == F.col("src")) & (F.col("z") == F.col("dst")), "left_semi")
    s = F.array_sort(F.array("x", "y", "z"))
    return t.select(s[0].alias("a"), s[1].alias("b"), s[2].alias("c"))


def truss_numbers(g: TypedGraph, up_to: int | None = None) -> DataFrame:
    """(src, dst, trussness): the largest k (up_to at most) such that the edge lies in at least k - 2 triangles of the k-truss."""
    e, out, k = cut(g.edges.select("src", "dst"), "edges"), [], 3
    t = cut(triangles(e), "triangles")
    out.append(e.withColumn("trussness", F.lit(2)))
    while up_to is None or k <= up_to:
        n = t.count()
        while True:
            sides = t.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("a").alias("src"), F.col("c").alias("dst")), F.struct(F.col("b").alias("src"), F.col("c").alias("dst")))).alias("s")).select("s.src", "s.dst")
            keep = cut(sides.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= k - 2).select("src", "dst"), "truss")
            edge = lambda p, q: keep.select(F.col("src").alias(p), F.col("dst").alias(q))
            nxt = cut(t.join(edge("a", "b"), ["a", "b"], "left_semi").join(edge("a", "c"), ["a", "c"], "left_semi").join(edge("b", "c"), ["b", "c"], "left_semi").select("a", "b", "c"), "triangles")
            drop(t)
            t, before = nxt, n
            n = t.count()
            if n == before:
                break
        if not keep.take(1):
            break
        out.append(keep.withColumn("trussness", F.lit(k)))
        k += 1
    return reduce(DataFrame.unionByName, out).groupBy("src", "dst").agg(F.max("trussness").alias("trussness"))


def ktruss(g: TypedGraph, k: int) -> DataFrame:
    """(community_id, id): components of the k-truss."""
    e = truss_numbers(g, k).where(F.col("trussness") >= k)
    return components(e).select("component_id", "id").withColumnRenamed("component_id", "community_id")


def motif_triangles(g: TypedGraph) -> DataFrame:
    """(labels, n): triangles by the sorted labels of their corners."""
    t = triangles(g.edges)
    for c in ("a", "b", "c"):
        t = t.join(g.vertices.select(F.col("id").alias(c), F.col("label").alias(f"l{c}")), c)
    return t.select(F.array_join(F.array_sort(F.array("la", "lb", "lc")), "|").alias("labels")).groupBy("labels").agg(F.count(F.lit(1)).alias("n"))


#: Vertices of a neighbourhood that one task takes for motif cliques.
MOST_NEAR = 5_000


def motif_cliques(g: TypedGraph, motif: list[tuple[str, str]], queries: DataFrame, hops: int = 1, exact: bool = False) -> DataFrame:
    """(q, id): a clique of the typed motif around each query, among the vertices up to `hops` edges away that are reached over labels of the motif: any two members whose labels the motif joins are adjacent.

    A maximal one, smallest ids first, or (exact) a largest one; connected.  For neighbourhoods of up
    to MOST_NEAR vertices; a larger one raises.
    """
    pairs = sorted({tuple(sorted(p)) for p in motif})
    a = g.concerned({x for p in pairs for x in p}).arcs.select("src", "src_label", "dst", "dst_label")
    near = queries.select("q", F.col("q").alias("id")).distinct()
    for _ in range(hops):
        near = cut(near.unionByName(near.join(a.withColumnRenamed("src", "id"), "id").select("q", F.col("dst").alias("id"))).distinct(), "near")
    if near.groupBy("q").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > MOST_NEAR).take(1):
        raise ValueError(f"a neighbourhood has more than {MOST_NEAR} vertices")
    inner = near.join(a.withColumnRenamed("src", "id"), "id").join(near.select("q", F.col("id").alias("dst")), ["q", "dst"], "left_semi")
    alone = near.where("q = id").join(g.vertices.select("id", F.col("label").alias("src_label")), "id").select("q", "id", "src_label", F.lit(None).cast("long").alias("dst"), F.lit(None).cast("string").alias("dst_label"))
    return inner.select("q", "id", "src_label", "dst", "dst_label").unionByName(alone).groupBy("q").applyInPandas(task("typedcom.operators.baselines:grown_clique", pairs, exact), "q long, id long")


def grown_clique(pdf, pairs, exact: bool):
    """Worker: a maximal or a largest motif clique around q."""
    import pandas as pd

    q, joined, label, adj = int(pdf["q"].iloc[0]), {tuple(p) for p in pairs}, {}, {}
    for a, x, b, y in pdf[["id", "src_label", "dst", "dst_label"]].itertuples(index=False):
        label[int(a)] = x
        if not pd.isna(b):
            label[int(b)] = y
            adj.setdefault(int(a), set()).add(int(b))
    fits = lambda u, v: v in adj.get(u, ()) or tuple(sorted((label[u], label[v]))) not in joined
    rest = [v for v in sorted(set(label) - {q}) if fits(q, v)]
    if not exact:
        clique, open_ = [q], rest
        while open_:  # the smallest that is joined to the clique so far
            v = next((v for v in open_ if any(v in adj.get(u, ()) for u in clique)), None)
            if v is None:
                break
            clique.append(v)
            open_ = [u for u in open_ if u != v and fits(u, v)]
        return pd.DataFrame({"q": q, "id": clique})
    best: list = [q]

    def connected(members: list) -> list:
        seen, todo, inside = {q}, [q], set(members)
        while todo:
            for u in adj.get(todo.pop(), ()):
                if u in inside and u not in seen:
                    seen.add(u)
                    todo.append(u)
        return sorted(seen)

    def grow(members: list, open_: list) -> None:
        nonlocal best
        whole = connected([*members, *open_])  # what is cut off from q can't come back
        if len(whole) <= len(best):
            return
        open_ = [v for v in open_ if v in whole]
        odd = next(((u, v) for i, u in enumerate(open_) for v in open_[i + 1 :] if not fits(u, v)), None)
        if odd is None:
            best = connected([*members, *open_])
            return
        u, v = odd
        grow([*members, u], [x for x in open_ if x != u and fits(u, x)])
        grow(members, [x for x in open_ if x != u])

    grow([q], rest)
    return pd.DataFrame({"q": q, "id": sorted(best)})
