"""All maximal rule communities: peeling, then components.

Peeling on counters keeps a table of vertices with their counters and a table of arcs, both written
once in buckets: the vertices by id, the arcs by the end that notices come from.  A round joins the
vertices that fell in the round before with their arcs, sums the notices per vertex and label, and
looks up the counters of the vertices that got some.  Only notices and the fallen are written; every
few rounds, or when the notices have become many, they are taken off the counters.  So neither arcs nor
counters are shuffled in a round, and over all rounds each arc gives at most one notice.

Once few vertices and arcs are left (`finish_below`), one task finishes the cascade: it stands for
many rounds of a few vertices each, whose cost would be all latency.  How many are left follows from
the degrees of the fallen, so no round counts arcs.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property, reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import TypedGraph
from ..plans.durable import cut, cut_by, drop
from ..plans.remote import task
from ..rules import RuleSet
from . import kernels
from .components import components

INF = kernels.INF
#: Arcs, and vertices, that one task takes at most: 24 bytes each, and as much again for the order of arcs.
FINISH_BELOW = 4_000_000
#: Rounds after which, or notices per vertex beyond which, counters are written anew.
MERGE_ROUNDS, MERGE_SHARE = 12, 0.5
ROUNDS = "id long, label string, r long"


@dataclass
class Detection:
    """communities(community_id, id, label) and rounds(id, label, r; r null for members)."""

    communities: DataFrame
    rounds: DataFrame
    graph: TypedGraph | None = None
    rules: RuleSet | None = None
    method: str = "frontier"

    @cached_property
    def stats(self) -> dict:
        """Rounds, vertex tests and notices of the method, as they follow from the removal rounds."""
        if self.method == "cascade":  # r is a superstep there
            return {"supersteps": self.rounds.agg(F.coalesce(F.max("r"), F.lit(0))).first()[0]}
        each = {r["method"]: r.asDict() for r in operation_counts(self.graph, self.rules, self.rounds).collect()}  # two rows
        return {k: each[self.method][k] for k in ("rounds", "tests", "notices")}

    def where(self, min_size: int = 1, max_size: int | None = None, label: str | None = None) -> DataFrame:
        """Communities of a size, or that have a label, with their sizes."""
        size = self.communities.groupBy("community_id").agg(F.count(F.lit(1)).alias("size"), F.collect_set("label").alias("labels")).where(F.col("size") >= min_size)
        size = size.where(F.col("size") <= max_size) if max_size else size
        size = size.where(F.array_contains("labels", label)) if label else size
        return self.communities.join(size.select("community_id", "size"), "community_id")


def needs(s: RuleSet) -> Column:
    """A map literal: label to its rules."""
    m = s.by_label()
    if not m:
        return F.from_json(F.lit("{}"), "map<string,array<struct<dst:string,k:int>>>")
    return F.create_map(*[x for lab, rs in m.items() for x in (F.lit(lab), F.array(*[F.struct(F.lit(d).alias("dst"), F.lit(k).alias("k")) for d, k in rs]))])


def _pair(pairs, a: str, b: str) -> Column:
    return reduce(lambda x, y: x | y, [(F.col(a) == x) & (F.col(b) == y) for x, y in sorted(pairs)], F.lit(False))


def rule_arcs(g: TypedGraph, s: RuleSet, either: bool = False) -> DataFrame:
    """Arcs that some rule of their source counts, or (either) of one of their ends: a filter on two label columns."""
    pairs = {(r.src, r.dst) for r in s.rules}
    return g.arcs.where(_pair(pairs | {(b, a) for a, b in pairs} if either else pairs, "src_label", "dst_label"))


def notice_arcs(g: TypedGraph, s: RuleSet) -> DataFrame:
    """(from, what, to): arcs against those that rules count, so that they start at the vertex that falls; as both directions are there, a filter too."""
    return g.arcs.where(_pair({(r.dst, r.src) for r in s.rules}, "src_label", "dst_label")).select(F.col("src").alias("from"), F.col("src_label").alias("what"), F.col("dst").alias("to"))


def counters(g: TypedGraph, s: RuleSet, arcs: DataFrame | None = None) -> DataFrame:
    """(id, label, slack array<struct<dst, s>>, deg): neighbours beyond need, per rule of the label, and how many arcs were counted."""
    arcs = rule_arcs(g, s) if arcs is None else arcs
    n = arcs.groupBy("src", "dst_label").agg(F.count(F.lit(1)).cast("int").alias("n")).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst_label", "n"))).alias("have"), F.sum("n").alias("deg"))
    v = g.vertices.where(F.col("label").isin(list(s.concerned))).select("id", "label")
    own = F.coalesce(F.element_at(needs(s), F.col("label")), F.array().cast("array<struct<dst:string,k:int>>"))
    slack = F.transform(own, lambda x: F.struct(x["dst"].alias("dst"), (F.coalesce(F.col("have")[x["dst"]], F.lit(0)) - x["k"]).alias("s")))
    return v.join(n, v["id"] == n["src"], "left").select("id", "label", slack.alias("slack"), F.coalesce("deg", F.lit(0)).alias("deg"))


def _short(col: str = "slack") -> Column:
    return F.exists(col, lambda x: x["s"] < 0)


def finish(pdf: pd.DataFrame, rules: list, base: int) -> pd.DataFrame:
    """Worker: the vertices of one graph that fall, given as arcs with codes of labels (vertices without arcs have dst -1)."""
    ids, rounds = kernels.peel_arrays(*(pdf[c].to_numpy(np.int64) for c in ("src", "dst", "code")), rules)
    fell = rounds > 0
    return pd.DataFrame({"id": ids[fell], "r": rounds[fell] + base})


def _finished(ruled: DataFrame, arcs: DataFrame, s: RuleSet, base: int = 0) -> DataFrame:
    """The vertices that fall from now on: ruled has the standing vertices with rules, arcs what is left between standing ones."""
    code = {x: i for i, x in enumerate(s.concerned)}
    number = F.element_at(F.create_map(*[F.lit(y) for x in code.items() for y in x]), F.col("label")) if code else F.lit(0)
    rows = arcs.select("src", "dst", F.col("src_label").alias("label")).unionByName(ruled.select(F.col("id").alias("src"), F.lit(-1).cast("long").alias("dst"), "label"))
    rules = [(code[a], code[b], k) for a, b, k in s.rows()]
    fell = rows.select("src", "dst", number.alias("code")).groupBy(F.lit(0).alias("one")).applyInPandas(task("typedcom.operators.detect:finish", rules, base), "id long, r long")
    return cut(fell.join(ruled, "id").select("id", "label", "r"), "finish")


def _all_rounds(g: TypedGraph, s: RuleSet, fallen: list[DataFrame]) -> DataFrame:
    """Rounds of the fallen, and null for all other concerned vertices."""
    fell = reduce(DataFrame.unionByName, fallen)
    stand = g.vertices.where(F.col("label").isin(list(s.concerned))).select("id", "label").join(fell.select("id"), "id", "left_anti")
    return cut(fell.unionByName(stand.withColumn("r", F.lit(None).cast("long"))), "rounds")


def _communities(g: TypedGraph, s: RuleSet, core: DataFrame) -> DataFrame:
    """Components of the core over all arcs of concerned labels."""
    ids = core.select("id")
    e = g.edges.join(ids, g.edges["src"] == ids["id"], "left_semi").join(ids, g.edges["dst"] == ids["id"], "left_semi")
    comp = components(e)
    return core.join(comp, "id", "left").select(F.coalesce("component_id", "id").alias("community_id"), "id", "label")


def small_components(pdf: pd.DataFrame) -> pd.DataFrame:
    """Worker: components of one graph (a, b; b -1 for single vertices)."""
    ids, low = kernels.join_arrays(pdf["a"].to_numpy(np.int64), pdf["b"].to_numpy(np.int64))
    return pd.DataFrame({"id": ids, "component_id": low})


def _detected(g: TypedGraph, s: RuleSet, rounds: DataFrame, method: str, small: int = 0) -> Detection:
    """small: vertices, and edges, up to which one task joins the core into components; their number is checked."""
    core = rounds.where("r is null").select("id", "label")
    if small and core.limit(small + 1).count() <= small:
        ids = core.select("id")
        e = g.edges.join(ids, g.edges["src"] == ids["id"], "left_semi").join(ids, g.edges["dst"] == ids["id"], "left_semi").select(F.col("src").alias("a"), F.col("dst").alias("b"))
        e = cut(e, "core")
        if e.limit(small + 1).count() <= small:
            rows = e.unionByName(ids.select(F.col("id").alias("a"), F.lit(-1).cast("long").alias("b")))
            comp = rows.groupBy(F.lit(0).alias("one")).applyInPandas(task("typedcom.operators.detect:small_components"), "id long, component_id long")
            return Detection(core.join(comp, "id").select(F.col("component_id").alias("community_id"), "id", "label"), rounds, g, s, method)
    return Detection(_communities(g, s, core), rounds, g, s, method)


def detect_sync(g: TypedGraph, s: RuleSet, max_rounds: int | None = None) -> Detection:
    """Every round tests every standing vertex again, from the arcs between standing vertices.

    A peel that has not ended after max_rounds raises.
    """
    g = g.concerned(s.concerned)
    alive, arcs, gone, i, old = cut(g.vertices.select("id", "label"), "alive"), rule_arcs(g, s), [], 0, None
    while True:
        i += 1
        ids = alive.select(F.col("id").alias("dst"))
        sub = TypedGraph(alive, g.edges)
        sub.arcs = arcs.join(ids, "dst", "left_semi")
        nxt = cut(counters(sub, s).select("id", "label", _short().alias("short")), "round")
        gone.append(cut(nxt.where("short").select("id", "label", F.lit(i).cast("long").alias("r")), "fell"))
        drop(old)
        if not gone[-1].take(1):
            break
        if max_rounds is not None and i >= max_rounds:
            raise RuntimeError(f"the peel did not end in {max_rounds} rounds")
        alive, old = nxt.where("not short").select("id", "label"), nxt
    return _detected(g, s, _all_rounds(g, s, gone), "sync")


def detect_frontier(g: TypedGraph, s: RuleSet, counted: bool = True, local_cascade: bool = False, finish_below: int = FINISH_BELOW, parts: int = 8) -> Detection:
    """Vertices are tested again only after a neighbour fell.

    counted: notices lower counters (the default); otherwise the touched vertices' neighbourhoods
    are read again.  local_cascade: each part of the vertices peels to its end before notices cross
    parts; the core is the same, r is then a superstep and no removal round.
    """
    g = g.concerned(s.concerned)
    mutual = rule_arcs(g, s, True)  # for the kernel, which follows arcs from the fallen
    if finish_below and not local_cascade:
        ruled = g.vertices.where(F.col("label").isin(list(s.by_label()))).select("id", "label")
        if all(x.limit(finish_below + 1).count() <= finish_below for x in (mutual, ruled)):
            return _detected(g, s, _all_rounds(g, s, [_finished(ruled, mutual, s)]), "frontier", finish_below)
    if counted and not local_cascade:
        return _by_notices(g, s, mutual, finish_below)
    return _by_states(g, s, local_cascade, parts)


def superstep(told: list[DataFrame], base: DataFrame) -> DataFrame:
    """(id, label, deg) of the vertices that the last of the tables told(id, what, n) makes fall; base has the counters before all of them."""
    last = len(told) - 1
    seen = reduce(DataFrame.unionByName, [t.withColumn("v", F.lit(v)) for v, t in enumerate(told)])  # fewer than vertices, or one round's
    mine = seen.groupBy("id").agg(F.collect_list(F.struct("what", "n", "v")).alias("told"), F.max("v").alias("v")).where(F.col("v") == last)
    taken = lambda x, upto: x["s"] - F.aggregate(F.filter("told", lambda t: (t["what"] == x["dst"]) & (t["v"] <= upto)), F.lit(0), lambda a, t: (a + t["n"]).cast("int"))
    j = mine.join(base, "id")
    return j.where(F.exists("slack", lambda x: taken(x, last) < 0) & ~F.exists("slack", lambda x: taken(x, last - 1) < 0)).select("id", "label", "deg")


def _merged(told: list[DataFrame], base: DataFrame) -> DataFrame:
    """Counters after all notices; only vertices that still stand."""
    sums = reduce(DataFrame.unionByName, told).groupBy("id", "what").agg(F.sum("n").cast("int").alias("n")).groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("what", "n"))).alias("told"))
    less = F.transform("slack", lambda x: F.struct(x["dst"].alias("dst"), (x["s"] - F.coalesce(F.col("told")[x["dst"]], F.lit(0))).alias("s")))
    return base.join(sums, "id", "left").select("id", "label", less.alias("slack"), "deg").where(~_short())


def notices(fell: DataFrame, back: DataFrame) -> DataFrame:
    """(id, what, n): what the fallen tell, summed by who is told and about which label."""
    return fell.select(F.col("id").alias("from")).join(back, "from").groupBy(F.col("to").alias("id"), "what").agg(F.count(F.lit(1)).cast("int").alias("n"))


def _by_notices(g: TypedGraph, s: RuleSet, mutual: DataFrame, finish_below: int) -> Detection:
    back = notice_arcs(g, s)
    back = back if g.by_src else cut_by(back, "from", "back")
    base = cut_by(counters(g, s, mutual).where(F.size("slack") > 0), "id", "state")
    stand, live = base.count(), mutual.count() if finish_below else 0
    gone, each, told, said, i = [], [], [], 0, 0
    fell = cut(base.where(_short()).select("id", "label", "deg"), "fell")
    while True:
        lost = fell.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("deg"), F.lit(0)).alias("arcs")).first()
        if not lost["n"]:
            break
        i += 1
        stand, live = stand - lost["n"], live - lost["arcs"]
        each.append(fell)
        gone.append(fell.select("id", "label", F.lit(i).cast("long").alias("r")))
        told.append(cut(notices(fell, back), "told"))
        said += told[-1].count()
        if finish_below and stand <= finish_below and live <= finish_below:
            down = reduce(DataFrame.unionByName, gone).select("id")
            ruled = base.select("id", "label").join(down, "id", "left_anti")
            left = mutual.join(down.withColumnRenamed("id", "src"), "src", "left_anti").join(down.withColumnRenamed("id", "dst"), "dst", "left_anti")
            gone.append(_finished(ruled, left, s, i))
            break
        fell = cut(superstep(told, base), "fell")
        if len(told) >= MERGE_ROUNDS or said > MERGE_SHARE * stand:
            old = base
            base = cut_by(_merged(told, base), "id", "state")
            for t in (*told, old):
                drop(t)
            # what the last round told is in the counters now, and so is who fell by it
            told, said = [], 0
    rounds = _all_rounds(g, s, gone or [fell.select("id", "label", F.lit(0).cast("long").alias("r"))])
    for t in (*told, *each, base, back):
        drop(t)
    return _detected(g, s, rounds, "frontier", finish_below)


def _by_states(g: TypedGraph, s: RuleSet, local_cascade: bool, parts: int) -> Detection:
    """Reading neighbourhoods again, or cascades inside parts: the table of standing vertices is written every round."""
    arcs = rule_arcs(g, s)
    back = notice_arcs(g, s)
    state, gone, i = cut(counters(g, s).drop("deg"), "state"), [], 0
    while True:
        old = state
        if local_cascade:
            state, fell = _local_round(state, arcs, parts)
        else:
            state, fell = state.where(~_short()), state.where(_short())
        fell = cut(fell.select("id", "label"), "fell")
        gone.append(fell.select("id", "label", F.lit(i + 1).cast("long").alias("r")))
        if not fell.take(1):
            break
        i += 1
        hit = fell.select(F.col("id").alias("from")).join(back, "from")
        if local_cascade:  # notices inside a part have been counted
            hit = hit.where(F.pmod(F.hash("from"), F.lit(parts)) != F.pmod(F.hash("to"), F.lit(parts)))
        told = hit.groupBy(F.col("to").alias("id"), "what").agg(F.count(F.lit(1)).cast("int").alias("n")).groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("what", "n"))).alias("told"))
        if local_cascade:
            less = F.transform("slack", lambda x: F.struct(x["dst"].alias("dst"), (x["s"] - F.coalesce(F.col("told")[x["dst"]], F.lit(0))).alias("s")))
            nxt = state.join(told, "id", "left").select("id", "label", less.alias("slack"))
        else:
            told = cut(told.select("id"), "told")
            touched = state.join(told, "id", "left_semi").select("id", "label")
            sub = TypedGraph(touched, g.edges)
            sub.arcs = arcs.join(touched.select(F.col("id").alias("src")), "src", "left_semi").join(state.select(F.col("id").alias("dst")), "dst", "left_semi")
            nxt = state.join(told, "id", "left_anti").unionByName(counters(sub, s).drop("deg"))
        state = cut(nxt, "state")
        drop(old)
    return _detected(g, s, _all_rounds(g, s, gone), "cascade" if local_cascade else "frontier")


def cascade(pdf: pd.DataFrame) -> pd.DataFrame:
    """Worker: one part of the vertices, peeled to its end with the arcs inside it."""
    state = pdf[pdf["dst"].isna()]
    slack = {v: {x["dst"]: x["s"] for x in s} for v, s in zip(state["id"], state["slack"], strict=True)}
    label = dict(zip(state["id"], state["label"], strict=True))
    to: dict = {}
    for a, b in pdf.loc[pdf["dst"].notna(), ["id", "dst"]].astype("int64").itertuples(index=False):
        to.setdefault(b, []).append(a)  # a counts b
    todo, fell = [v for v, s in slack.items() if any(x < 0 for x in s.values())], set()
    while todo:
        v = todo.pop()
        if v in fell:
            continue
        fell.add(v)
        for u in to.get(v, ()):
            if u in slack and u not in fell and label[v] in slack[u]:
                slack[u][label[v]] -= 1
                if slack[u][label[v]] < 0:
                    todo.append(u)
    ids = list(slack)
    return pd.DataFrame({"id": ids, "label": [label[v] for v in ids], "slack": [[{"dst": d, "s": n} for d, n in slack[v].items()] for v in ids], "fell": [v in fell for v in ids]})


def _local_round(state: DataFrame, arcs: DataFrame, parts: int) -> tuple[DataFrame, DataFrame]:
    part = lambda c: F.pmod(F.hash(c), F.lit(parts))
    own = state.select(part("id").alias("part"), "id", F.lit(None).cast("long").alias("dst"), "label", "slack")
    inner = arcs.where(part("src") == part("dst")).join(state.select(F.col("id").alias("src")), "src", "left_semi").select(part("src").alias("part"), F.col("src").alias("id"), "dst", F.lit(None).cast("string").alias("label"), F.lit(None).cast("array<struct<dst:string,s:int>>").alias("slack"))
    done = cut(own.unionByName(inner).groupBy("part").applyInPandas(task("typedcom.operators.detect:cascade"), "id long, label string, slack array<struct<dst:string,s:int>>, fell boolean"), "part")
    return done.where("not fell").drop("fell"), done.where("fell")


def home(g: TypedGraph, s: RuleSet, queries: DataFrame, detection: Detection | None = None) -> DataFrame:
    """(q, id, label): the maximal community of each query vertex (column q); nothing for a vertex of none."""
    d = detection or detect_frontier(g, s)
    c = d.communities
    at = queries.select("q").distinct().join(c.select(F.col("id").alias("q"), "community_id"), "q")
    return at.join(c, "community_id").select("q", "id", "label")


def operation_counts(g: TypedGraph, s: RuleSet, rounds: DataFrame) -> DataFrame:
    """(method, rounds, tests, notices) from removal rounds: what each method has to do."""
    top = rounds.agg(F.coalesce(F.max("r"), F.lit(0)).alias("rounds"))
    each = rounds.crossJoin(top)  # one row on the right
    sync = each.agg(F.sum(F.least(F.coalesce("r", F.col("rounds") + 1), F.col("rounds") + 1)).alias("tests"))
    a = rule_arcs(g.concerned(s.concerned), s)
    late = F.lit(INF)
    n = a.join(rounds.select(F.col("id").alias("src"), F.coalesce("r", late).alias("to")), "src").join(rounds.select(F.col("id").alias("dst"), F.coalesce("r", late).alias("from")), "dst").where(F.col("from") < F.col("to")).agg(F.count(F.lit(1)).alias("notices"))
    row = top.crossJoin(sync).crossJoin(n)
    return row.select(F.lit("sync").alias("method"), "rounds", "tests", F.lit(0).cast("long").alias("notices")).unionByName(row.select(F.lit("frontier").alias("method"), "rounds", (rounds.count() + F.col("notices")).alias("tests"), "notices"))
