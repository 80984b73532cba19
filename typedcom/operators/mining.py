"""Rules from example communities."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TypedGraph
from ..rules import Rule, RuleSet
from .detect import Detection, detect_frontier


def mine_rules_many(g: TypedGraph, truth: DataFrame) -> DataFrame:
    """(group_id, src_label, dst_label, k): for each pair of a group's labels, the least typed degree inside the group; pairs with k = 0 are left out.

    A vertex without any neighbour of a label makes k zero, so a pair is kept only if as many members
    have such neighbours as the group has members of the source label.
    """
    m = truth.select("group_id", "id").distinct().join(g.vertices.select("id", "label"), "id")
    inner = m.select("group_id", F.col("id").alias("src")).join(g.arcs, "src").join(m.select("group_id", F.col("id").alias("dst")), ["group_id", "dst"], "left_semi")
    n = inner.groupBy("group_id", "src", "src_label", "dst_label").agg(F.count(F.lit(1)).alias("n"))
    least = n.groupBy("group_id", "src_label", "dst_label").agg(F.min("n").alias("k"), F.count(F.lit(1)).alias("have"))
    size = m.groupBy("group_id", F.col("label").alias("src_label")).agg(F.count(F.lit(1)).alias("members"))
    return least.join(size, ["group_id", "src_label"]).where("have = members").select("group_id", "src_label", "dst_label", F.col("k").cast("int").alias("k"))


def mine_rules(g: TypedGraph, members: DataFrame) -> RuleSet:
    """The rules of one example; all its labels are concerned."""
    one = members.select(F.lit(0).alias("group_id"), "id")
    labels = [r["label"] for r in members.select("id").distinct().join(g.vertices, "id").select("label").distinct().collect()]
    return RuleSet([Rule(r["src_label"], r["dst_label"], r["k"]) for r in mine_rules_many(g, one).collect()], labels)


def relax_until(g: TypedGraph, s: RuleSet, min_communities: int = 2, max_steps: int = 10) -> tuple[RuleSet, Detection, int]:
    """Lowers a largest k, one step at a time, until enough communities are found: (rules, detection, steps)."""
    for step in range(max_steps + 1):
        d = detect_frontier(g, s)
        if d.communities.select("community_id").distinct().count() >= min_communities or step == max_steps or not s.rules:
            break
        s = s.relaxed()
    return s, d, step
