"""Communities and indexes under edge changes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..model import TypedGraph
from ..plans.durable import cut
from ..rules import RuleSet
from .components import components
from .detect import Detection
from .rounds import ONE_TASK, lower_rounds, raise_rounds
from .search import KEPT, open_searches, update_searches


def normalised(g: TypedGraph, changes: DataFrame) -> DataFrame:
    """(op, src, dst): the edges that a batch really adds and deletes: all insertions, then all deletions.

    Insertions of edges that are there, deletions of edges that are not, repeats, loops, and edges
    that are inserted and deleted at once change nothing.  Edges at vertices that the graph does not
    have are left out.
    """
    c = changes.select("op", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).where("src <> dst").distinct()
    ids = g.vertices.select("id")
    c = c.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
    adds, dels = c.where("op = 'add'"), c.where("op = 'del'")
    e = g.edges.select("src", "dst")
    new = adds.join(e, ["src", "dst"], "left_anti").join(dels, ["src", "dst"], "left_anti")
    return cut(new.unionByName(dels.join(e, ["src", "dst"], "left_semi")).select("op", "src", "dst"), "changes")


def with_changes(g: TypedGraph, changes: DataFrame) -> TypedGraph:
    """The graph after normalised changes, as a view: only the changes are written, edges and arcs are read where they lie."""
    one = changes.select("op", "src", "dst")
    both = one.unionByName(one.select("op", F.col("dst").alias("src"), F.col("src").alias("dst")))
    lab = g.vertices.select("id", "label")
    arcs = both.join(lab.select(F.col("id").alias("src"), F.col("label").alias("src_label")), "src").join(lab.select(F.col("id").alias("dst"), F.col("label").alias("dst_label")), "dst")
    arcs = cut(arcs.select("op", "src", "dst", "src_label", "dst_label"), "delta")
    pick = lambda df, op: df.where(F.col("op") == op).drop("op")
    out = TypedGraph(g.vertices, g.edges.select("src", "dst").join(pick(one, "del"), ["src", "dst"], "left_anti").unionByName(pick(one, "add")))
    out.arcs = g.arcs.join(pick(arcs, "del").select("src", "dst"), ["src", "dst"], "left_anti").unionByName(pick(arcs, "add")).select("src", "dst", "src_label", "dst_label")
    return out


def relevant_changes(changes: DataFrame, probes: DataFrame) -> DataFrame:
    """(query_id, op, src, dst): changes with both ends in a query's probed set (query_id, id); others leave its subgraph as it is."""
    p = probes.select("query_id", "id").distinct()
    one = changes.join(p.select("query_id", F.col("id").alias("src")), "src")
    return one.join(p.select("query_id", F.col("id").alias("dst")), ["query_id", "dst"], "left_semi").select("query_id", "op", "src", "dst")


def _updated_rounds(g: TypedGraph, s: RuleSet, rounds: DataFrame, changes: DataFrame, mode: str, one_task: int) -> tuple[TypedGraph, DataFrame]:
    ends = lambda op: changes.where(F.col("op") == op).select(F.explode(F.array("src", "dst")).alias("id"))
    grown = with_changes(g, changes.where("op = 'add'"))
    up = raise_rounds(grown, s, rounds, ends("add"), mode, one_task=one_task)
    new = with_changes(grown, changes.where("op = 'del'"))
    return new, lower_rounds(new, s, up, ends("del"), one_task=one_task)


def update_rounds(g: TypedGraph, s: RuleSet, rounds: DataFrame, changes: DataFrame, mode: str = "jump", one_task: int = ONE_TASK) -> DataFrame:
    """The round index after a batch: insertions first, then deletions; only vertices whose round may move are read again."""
    return _updated_rounds(g, s, rounds, normalised(g, changes), mode, one_task)[1]


def update_detection(g: TypedGraph, s: RuleSet, before: Detection, changes: DataFrame, mode: str = "jump", one_task: int = ONE_TASK) -> Detection:
    """Communities and rounds after a batch; the result's graph is the new one, so that batches can follow each other.

    Rounds are brought up to date, not peeled again: a fall can only spread from deleted edges, and a
    fallen vertex can rise only if it is joined to an inserted edge by vertices that fell too.  Only
    communities that lose or gain a member, or hold an end of a change, are joined into components again.
    """
    changes = normalised(g, changes)
    new, rounds = _updated_rounds(g, s, before.rounds, changes, mode, one_task)
    core, old = rounds.where("r is null").select("id", "label"), before.communities.select("community_id", "id")
    lost, back = old.select("id").join(core, "id", "left_anti"), cut(core.join(old, "id", "left_anti").select("id"), "back")
    arcs = new.concerned(s.concerned).arcs
    near = arcs.join(back.withColumnRenamed("id", "src"), "src", "left_semi").select(F.col("dst").alias("id"))
    ends = changes.select(F.explode(F.array("src", "dst")).alias("id"))
    hit = cut(old.join(reduce(DataFrame.unionByName, [lost, near, ends]).distinct(), "id", "left_semi").select("community_id").distinct(), "hit")
    keep = old.join(hit, "community_id", "left_anti")
    redo = old.join(hit, "community_id", "left_semi").select("id").join(core.select("id"), "id", "left_semi").unionByName(back)
    redo = cut(redo, "redo")
    inner = arcs.where("src < dst").select("src", "dst").join(redo.withColumnRenamed("id", "src"), "src", "left_semi").join(redo.withColumnRenamed("id", "dst"), "dst", "left_semi")
    made = redo.join(components(inner), "id", "left").select(F.coalesce("component_id", "id").alias("community_id"), "id")
    found = cut(keep.unionByName(made).join(core, "id").select("community_id", "id", "label"), "communities")
    return Detection(found, rounds, new, s)


def window_changes(rows: DataFrame, seconds: int) -> DataFrame:
    """(op, src, dst, ts): the changes of a sliding-window graph; rows has src, dst, ts.

    A row keeps its edge for `seconds`; an edge that is renewed in time stays, so it is added at the
    first row of a run of rows and deleted that long after the last one.
    """
    w = Window.partitionBy("src", "dst").orderBy("ts")
    gap = F.unix_micros("ts")
    r = rows.select("src", "dst", F.col("ts").cast("timestamp").alias("ts")).distinct()
    r = r.withColumn("before", F.lag("ts").over(w)).withColumn("after", F.lead("ts").over(w))
    far = lambda a, b: b - a >= F.lit(seconds * 1_000_000)
    adds = r.where(F.col("before").isNull() | far(F.unix_micros("before"), gap)).select(F.lit("add").alias("op"), "src", "dst", "ts")
    dels = r.where(F.col("after").isNull() | far(gap, F.unix_micros("after"))).select(F.lit("del").alias("op"), "src", "dst", F.timestamp_micros(gap + F.lit(seconds * 1_000_000)).alias("ts"))
    return adds.unionByName(dels)


class GraphStore:
    """A graph as a base in buckets and small tables of changes; a new base is written once `compact_every` batches have come."""

    def __init__(self, g: TypedGraph, compact_every: int = 8):
        self.g, self.pending, self.every = g if g.by_src else g.saved(), 0, compact_every

    def apply(self, changes: DataFrame) -> tuple[TypedGraph, DataFrame]:
        """The graph after a batch, and what the batch really changed."""
        real = normalised(self.g, changes)
        self.g, self.pending = with_changes(self.g, real), self.pending + 1
        if self.pending % self.every == 0:
            self.g = self.g.saved()
        return self.g, real


__all__ = ["KEPT", "GraphStore", "normalised", "open_searches", "relevant_changes", "update_detection", "update_rounds", "update_searches", "window_changes", "with_changes"]
