"""Typed degrees, rule tests and community checks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TypedGraph
from ..rules import RuleSet
from .components import components


def label_counts(g: TypedGraph, labels=None) -> DataFrame:
    """(id, dst_label, n): how many neighbours of each label a vertex has; partial sums before the one shuffle."""
    arcs = g.arcs if labels is None else g.arcs.where(F.col("src_label").isin(list(labels)) & F.col("dst_label").isin(list(labels)))
    return arcs.groupBy(F.col("src").alias("id"), "dst_label").agg(F.count(F.lit(1)).alias("n"))


def rule_check(g: TypedGraph, s: RuleSet) -> DataFrame:
    """(id, label, src_label, dst_label, need, have, ok) for every concerned vertex and rule of its label."""
    rules = s.frame(g.vertices.sparkSession)
    v = g.vertices.where(F.col("label").isin(list(s.concerned))).join(F.broadcast(rules), F.col("label") == F.col("src_label"))  # one row per rule
    n = label_counts(g, s.concerned)
    return v.join(n, ["id", "dst_label"], "left").select("id", "label", "key", "dst_label", F.col("k").alias("need"), F.coalesce("n", F.lit(0)).alias("have"), (F.coalesce("n", F.lit(0)) >= F.col("k")).alias("ok"))


def qualified(g: TypedGraph, s: RuleSet) -> DataFrame:
    """(id, label, key, ok): concerned label and all its rules hold."""
    held = rule_check(g, s).groupBy("id").agg(F.bool_and("ok").alias("ok"))
    return g.vertices.join(held, "id", "left").select("id", "label", "key", (F.col("label").isin(list(s.concerned)) & F.coalesce("ok", F.lit(True))).alias("ok"))


def edge_label_check(g: TypedGraph, s: RuleSet) -> DataFrame:
    """(id, label, key, ok) for rules that name an edge label or a direction; g.edges has elabel, and src -> dst is the direction."""
    rules = g.vertices.sparkSession.createDataFrame([(r.src, r.dst, r.k, r.via, r.direction) for r in s.rules], "src_label string, dst_label string, k int, via string, direction string")
    e = g.edges.select("src", "dst", "elabel")
    arcs = e.withColumn("way", F.lit("out")).unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "elabel", F.lit("in").alias("way")))
    lab = g.vertices.select("id", "label")
    arcs = arcs.join(lab.select(F.col("id").alias("src"), F.col("label").alias("src_label")), "src").join(lab.select(F.col("id").alias("dst"), F.col("label").alias("dst_label")), "dst")
    fits = (F.col("via").isNull() | (F.col("via") == F.col("elabel"))) & ((F.col("direction") == "any") | (F.col("direction") == F.col("way")))
    n = arcs.join(F.broadcast(rules), ["src_label", "dst_label"]).where(fits).groupBy(F.col("src").alias("id"), "dst_label", F.coalesce("via", F.lit("")).alias("via"), "direction").agg(F.countDistinct("dst").alias("n"))
    v = g.vertices.where(F.col("label").isin(list(s.concerned))).join(F.broadcast(rules.withColumn("via", F.coalesce("via", F.lit("")))), F.col("label") == F.col("src_label"), "left")
    return v.join(n, ["id", "dst_label", "via", "direction"], "left").groupBy("id", "label", "key").agg(F.bool_and(F.col("k").isNull() | (F.coalesce("n", F.lit(0)) >= F.col("k"))).alias("ok"))


def is_community(g: TypedGraph, s: RuleSet, members: DataFrame) -> DataFrame:
    """One row (size, qualified, connected, valid): whether the subgraph on members is a rule community."""
    sub = g.induced(members)
    ok = qualified(sub, s).agg(F.count(F.lit(1)).alias("size"), F.coalesce(F.bool_and("ok"), F.lit(False)).alias("qualified"))
    parts = components(sub.edges).agg(F.countDistinct("component_id").alias("c"), F.count(F.lit(1)).alias("m"))
    both = ok.crossJoin(parts)  # one row each
    connected = ((F.col("c") == 1) & (F.col("m") == F.col("size"))) | (F.col("size") == 1)
    return both.select("size", "qualified", connected.alias("connected"), (F.col("qualified") & connected).alias("valid"))
