"""The removal-round index on DataFrames.

A vertex's round is one more than the least, over its rules, k-th largest round among neighbours of
the wanted label; without rules it never leaves.  NULL stands for never.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..model import TypedGraph
from ..plans.durable import cut, drop
from ..plans.remote import task
from ..rules import RuleSet
from . import kernels
from .detect import FINISH_BELOW, INF, detect_frontier, rule_arcs

#: Arcs, vertices and seeds that one task takes at most: some 100 MB as Python objects.
ONE_TASK = 400_000


def round_index(g: TypedGraph, s: RuleSet, finish_below: int = FINISH_BELOW) -> DataFrame:
    """(id, label, r) of every concerned vertex: the superstep of the peel that removes it."""
    return detect_frontier(g, s, finish_below=finish_below).rounds


def calculated(g: TypedGraph, s: RuleSet, rounds: DataFrame, ids: DataFrame | None = None) -> DataFrame:
    """(id, calc): rounds that follow from the neighbours' rounds, for all vertices or those of ids."""
    spark = rounds.sparkSession
    rules = s.frame(spark)
    v = rounds.select("id", "label") if ids is None else rounds.select("id", "label").join(ids.select("id").distinct(), "id", "left_semi")
    arcs = rule_arcs(g, s)
    arcs = arcs if ids is None else arcs.join(ids.select(F.col("id").alias("src")).distinct(), "src", "left_semi")
    near = arcs.join(rounds.select(F.col("id").alias("dst"), F.coalesce("r", F.lit(INF)).alias("r")), "dst")
    nth = near.withColumn("nth", F.row_number().over(Window.partitionBy("src", "dst_label").orderBy(F.desc("r"))))
    kth = nth.join(F.broadcast(rules), ["src_label", "dst_label"]).where("nth = k").select(F.col("src").alias("id"), "dst_label", "r")
    each = v.join(F.broadcast(rules), F.col("label") == F.col("src_label")).join(kth, ["id", "dst_label"], "left").groupBy("id").agg(F.min(F.coalesce("r", F.lit(0))).alias("low"))
    n = rounds.count()
    up = F.when(F.col("low").isNull() | (F.col("low") + 1 > n), F.lit(None).cast("long")).otherwise(F.col("low") + 1)
    return v.join(each, "id", "left").select("id", up.alias("calc"))


def round_violations(g: TypedGraph, s: RuleSet, rounds: DataFrame) -> DataFrame:
    """(id, r, calc) where the index does not hold; empty for a right one."""
    return rounds.join(calculated(g, s, rounds), "id").where(~F.col("r").eqNullSafe(F.col("calc"))).select("id", "r", "calc")


def settle_task(pdf: pd.DataFrame, rules, concerned, how: str) -> pd.DataFrame:
    """Worker: the index of one graph after changes: rows (src, dst, label, r) of arcs (what 0), vertices (1) and seeds (2)."""
    v, arcs = pdf[pdf["what"] == 1], pdf[pdf["what"] == 0]
    label = {int(i): x for i, x in zip(v["src"], v["label"], strict=True)}
    adj: dict = {}
    for a, b in arcs[["src", "dst"]].astype("int64").itertuples(index=False):
        adj.setdefault(a, []).append(b)
    g = kernels.Graph(label, adj, rules, concerned)
    rounds = {int(i): INF if pd.isna(r) else int(r) for i, r in zip(v["src"], v["r"], strict=True)}
    before = dict(rounds)
    seeds = pdf.loc[pdf["what"] == 2, "src"].astype("int64").tolist()
    kernels.lower_rounds(g, rounds, seeds) if how == "lower" else kernels.raise_rounds(g, rounds, seeds, how)
    moved = [i for i, r in rounds.items() if r != before[i]]
    return pd.DataFrame({"id": np.array(moved, np.int64), "calc": pd.array([None if rounds[i] == INF else rounds[i] for i in moved], "Int64")})


def _with_moves(rounds: DataFrame, moved: DataFrame) -> DataFrame:
    m = moved.select("id", "calc", F.lit(True).alias("moved"))
    return cut(rounds.join(m, "id", "left").select("id", "label", F.when(F.col("moved"), F.col("calc")).otherwise(F.col("r")).alias("r")), "rounds")


def _one_task(g: TypedGraph, s: RuleSet, rounds: DataFrame, seeds: DataFrame, how: str, below: int) -> DataFrame | None:
    """The index brought up to date in one task, if the graph has no more arcs and vertices than `below`."""
    arcs = rule_arcs(g, s, True)
    if not below or any(x.limit(below + 1).count() > below for x in (arcs, rounds, seeds)):
        return None
    none = F.lit(None).cast("long")
    rows = arcs.select(F.lit(0).alias("what"), "src", "dst", F.col("src_label").alias("label"), none.alias("r"))
    rows = rows.unionByName(rounds.select(F.lit(1).alias("what"), F.col("id").alias("src"), none.alias("dst"), "label", "r")).unionByName(seeds.select(F.lit(2).alias("what"), F.col("id").alias("src"), none.alias("dst"), F.lit("").alias("label"), none.alias("r")))
    moved = rows.groupBy(F.lit(0).alias("one")).applyInPandas(task("typedcom.operators.rounds:settle_task", s.rows(), list(s.concerned), how), "id long, calc long")
    return _with_moves(rounds, moved)


def _settle(g: TypedGraph, s: RuleSet, rounds: DataFrame, seeds: DataFrame, up: bool, steps: int | None) -> DataFrame:
    """Set-at-a-time propagation: recompute the active vertices; those that moved activate whom it concerns.  More than `steps` steps raise."""
    rounds, active = cut(rounds.select("id", "label", "r"), "rounds"), cut(seeds.select("id").distinct(), "active")
    arcs, i = rule_arcs(g, s), 0
    old, new, own = F.coalesce("r", F.lit(INF)), F.coalesce("calc", F.lit(INF)), F.coalesce("own", F.lit(INF))
    while active.take(1):
        i += 1
        if steps is not None and i > steps:
            raise RuntimeError(f"rounds did not settle in {steps} steps")
        moved = rounds.join(calculated(g, s, rounds, active), "id").where(new > old if up else new < old)
        moved = cut(moved.select("id", "r", "calc"), "moved")
        before, rounds = rounds, _with_moves(rounds, moved)
        hit = moved.select(F.col("id").alias("dst"), old.alias("was"), new.alias("now")).join(arcs, "dst").join(rounds.select(F.col("id").alias("src"), F.col("r").alias("own")), "src")
        hit = hit.where((own > F.col("was")) & (own <= F.col("now")) & (own < INF)) if up else hit.where(own > F.col("now") + 1)
        done, active = active, cut(hit.select(F.col("src").alias("id")).distinct(), "active")
        for t in (before, moved, done):
            drop(t)
    return rounds


def raise_rounds(g: TypedGraph, s: RuleSet, rounds: DataFrame, seeds: DataFrame, mode: str = "jump", steps: int | None = None, one_task: int = ONE_TASK) -> DataFrame:
    """The index after insertions that touch seeds; g is the new graph.

    literal: increases travel step by step.  jump: all finite rounds that could rise are lifted to
    never and settle downwards, which costs no count up to infinity around a new community.
    """
    if (small := _one_task(g, s, rounds, seeds, mode, one_task)) is not None:
        return small
    if mode == "literal":
        return _settle(g, s, rounds, seeds, True, steps)
    arcs, reach = rule_arcs(g, s), cut(rounds.where("r is not null").join(seeds.select("id").distinct(), "id", "left_semi").select("id"), "lift")
    finite, edge = rounds.where("r is not null").select("id"), reach
    while edge.take(1):  # ends: every step reaches further vertices
        edge = cut(arcs.join(edge.select(F.col("id").alias("dst")), "dst", "left_semi").select(F.col("src").alias("id")).distinct().join(finite, "id", "left_semi").join(reach, "id", "left_anti"), "edge")
        reach = cut(reach.unionByName(edge), "lift")
    lifted = rounds.join(reach.withColumn("up", F.lit(True)), "id", "left").select("id", "label", F.when(F.col("up"), F.lit(None)).otherwise(F.col("r")).alias("r"))
    return _settle(g, s, lifted, reach, False, steps)


def lower_rounds(g: TypedGraph, s: RuleSet, rounds: DataFrame, seeds: DataFrame, steps: int | None = None, one_task: int = ONE_TASK) -> DataFrame:
    """The index after deletions that touch seeds; g is the new graph."""
    small = _one_task(g, s, rounds, seeds, "lower", one_task)
    return _settle(g, s, rounds, seeds, False, steps) if small is None else small
