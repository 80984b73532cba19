"""Cost and quality measures."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..model import TypedGraph
from ..operators.counts import label_counts
from ..plans.durable import cut
from ..plans.remote import task


def label_similarity(g: TypedGraph, pairs: DataFrame) -> DataFrame:
    """(u, v, sim): Jaccard similarity of the neighbours' label multisets, for pairs of one label."""
    n = label_counts(g)
    lab = g.vertices.select("id", "label")
    same = pairs.join(lab.select(F.col("id").alias("u"), F.col("label").alias("lu")), "u").join(lab.select(F.col("id").alias("v"), F.col("label").alias("lv")), "v").where("lu = lv").select("u", "v")
    one = same.join(n.select(F.col("id").alias("u"), "dst_label", F.col("n").alias("x")), "u").withColumn("y", F.lit(0).cast("long"))
    two = same.join(n.select(F.col("id").alias("v"), "dst_label", F.col("n").alias("y")), "v").withColumn("x", F.lit(0).cast("long"))
    both = one.select("u", "v", "dst_label", "x", "y").unionByName(two.select("u", "v", "dst_label", "x", "y")).groupBy("u", "v", "dst_label").agg(F.sum("x").alias("x"), F.sum("y").alias("y"))
    sim = both.groupBy("u", "v").agg((F.sum(F.least("x", "y")) / F.sum(F.greatest("x", "y"))).alias("sim"))
    return same.join(sim, ["u", "v"], "left").select("u", "v", F.coalesce("sim", F.lit(0.0)).alias("sim"))


#: Profiles of a label in a community that meet as one block, and rows of a block compared at a time.
BLOCK, AT_A_TIME = 2_048, 256


def community_similarity(g: TypedGraph, communities: DataFrame, by=()) -> DataFrame:
    """(*by, community_id, label, avg_sim, pairs): mean similarity of the pairs of a label inside a community; by: further columns that tell communities apart.

    Vertices with the same neighbour counts are one profile with a number, so pairs of profiles are
    compared instead of pairs of vertices, in blocks on arrays: no pair is a row.  A label with one
    vertex has no row.
    """
    n = cut(label_counts(g), "counts")
    labels = [r[0] for r in n.select("dst_label").distinct().orderBy("dst_label").collect()]  # labels of a graph
    none = F.array(*[F.lit(0).cast("long")] * len(labels)) if labels else F.array().cast("array<long>")
    each = F.array(*[F.sum(F.when(F.col("dst_label") == x, F.col("n")).otherwise(0)) for x in labels]) if labels else none
    key = [*by, "community_id", "label"]
    m = communities.select(*key, "id").join(n.groupBy("id").agg(each.alias("profile")), "id", "left").withColumn("profile", F.coalesce("profile", none))
    p = cut(m.groupBy(*key, "profile").agg(F.count(F.lit(1)).alias("times")), "profiles")
    blocks = p.groupBy(*key).agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"), F.sum("times").alias("size")).where("size > 1").drop("size")
    p = p.join(blocks, key).withColumn("own", F.pmod(F.xxhash64("profile"), F.col("blocks")).cast("int"))
    p = p.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select(*key, F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "times", "profile")
    kinds = dict(p.dtypes)
    parts = int(p.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sums = p.repartition(parts, *key, "i", "j").sortWithinPartitions(*key, "i", "j").mapInPandas(task("typedcom.functions.measures:similar_blocks", [*key, "i", "j"]), ", ".join(f"`{c}` {kinds[c]}" for c in [*key, "i", "j"]) + ", sim double, n long")
    return sums.groupBy(*key).agg(F.sum("sim").alias("sim"), F.sum("n").alias("pairs")).where("pairs > 0").select(*key, (F.col("sim") / F.col("pairs")).alias("avg_sim"), "pairs")


def similar_blocks(batches, key: list):
    """Worker: rows in order of key, as they come; for each key the sum of similarities over its pairs of vertices, and how many pairs they are."""
    held = None
    for pdf in batches:
        pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
        new = (pdf[key] != pdf[key].shift()).any(axis=1).to_numpy()
        first = np.flatnonzero(new)
        if not len(first):
            continue
        yield _similar(pdf.iloc[: first[-1]], first[:-1], key)
        held = pdf.iloc[first[-1] :]  # its key may go on
    if held is not None and len(held):
        yield _similar(held, np.zeros(1, np.int64), key)


def _similar(pdf: pd.DataFrame, first: np.ndarray, key: list) -> pd.DataFrame:
    """first: where the keys begin."""
    out = pdf.iloc[first][key].reset_index(drop=True)
    if not len(first):
        return out.assign(sim=np.zeros(0), n=np.zeros(0, np.int64))
    counts, times, own = np.stack(pdf["profile"].to_numpy()).astype(np.int64), pdf["times"].to_numpy(np.int64), pdf["own"].to_numpy()
    sims = []
    for a, b, i, j in zip(first, [*first[1:], len(pdf)], out["i"], out["j"], strict=True):
        c, t, left = counts[a:b], times[a:b], own[a:b] == i
        if i != j:
            sims.append((_similarity(c[left], t[left], c[~left], t[~left]), int(t[left].sum()) * int(t[~left].sum())))
            continue
        alike = (c.sum(axis=1) > 0).astype(np.float64)  # a profile with itself
        size = int(t.sum())
        sims.append(((_similarity(c, t, c, t) - float(t @ alike)) / 2, size * (size - 1) // 2))
    return out.assign(sim=[x for x, _ in sims], n=[x for _, x in sims])


def _similarity(a: np.ndarray, s: np.ndarray, b: np.ndarray, t: np.ndarray) -> float:
    """Sum over all pairs of rows, each as often as the product of its times, of the sum of lesser over the sum of greater counts; 0 where both have none."""
    total, sums = 0.0, b.sum(axis=1)
    for k in range(0, len(a), AT_A_TIME):
        x = a[k : k + AT_A_TIME]
        low = np.zeros((len(x), len(b)), np.int64)
        for c in range(a.shape[1]):
            low += np.minimum(x[:, c, None], b[None, :, c])
        high = x.sum(axis=1)[:, None] + sums[None, :] - low
        total += float(s[k : k + AT_A_TIME] @ (low / np.maximum(high, 1)) @ t)
    return total


def size_ratio(found: DataFrame) -> DataFrame:
    """(method, q, ratio): size over the best known size of the query; column method names who found it."""
    best = F.min("size").over(Window.partitionBy("q"))
    return found.where("status = 'found'").select("method", "q", (F.col("size") / best).alias("ratio"))


def f1_pairs(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(found_id, group_id, f1) of all sets that meet.  found(found_id, id), truth(group_id, id); sets may overlap."""
    a, b = found.select("found_id", "id").distinct(), truth.select("group_id", "id").distinct()
    both = a.join(b, "id").groupBy("found_id", "group_id").agg(F.count(F.lit(1)).alias("n"))
    na, nb = a.groupBy("found_id").agg(F.count(F.lit(1)).alias("a")), b.groupBy("group_id").agg(F.count(F.lit(1)).alias("b"))
    return both.join(na, "found_id").join(nb, "group_id").select("found_id", "group_id", (2 * F.col("n") / (F.col("a") + F.col("b"))).alias("f1"))


def f1_best(found: DataFrame, truth: DataFrame, min_f1: float = 0.0) -> DataFrame:
    """Each found set with its best truth group; ties to the smallest group."""
    p = f1_pairs(found, truth).where(F.col("f1") > min_f1)
    return p.groupBy("found_id").agg(F.min_by("group_id", F.struct(-F.col("f1"), F.col("group_id"))).alias("group_id"), F.max("f1").alias("f1"))


def f1_one_to_one(found: DataFrame, truth: DataFrame) -> DataFrame:
    """A matching by best mutual choice: every pass takes all pairs that are each other's best, which is the greedy matching by falling F1."""
    p, out = cut(f1_pairs(found, truth), "f1"), []
    while True:  # ends: every pass matches a pair, or none is left
        order = [F.desc("f1"), F.asc("found_id"), F.asc("group_id")]
        r = p.withColumn("a", F.row_number().over(Window.partitionBy("found_id").orderBy(*order))).withColumn("b", F.row_number().over(Window.partitionBy("group_id").orderBy(*order)))
        won = cut(r.where("a = 1 and b = 1").select("found_id", "group_id", "f1"), "won")
        if not won.take(1):
            break
        out.append(won)
        p = cut(p.join(won.select("found_id"), "found_id", "left_anti").join(won.select("group_id"), "group_id", "left_anti"), "f1")
    res = out[0] if out else p.limit(0)
    for w in out[1:]:
        res = res.unionByName(w)
    return res


def f1_summary(mapped: DataFrame, by: str) -> DataFrame:
    """One row: least, largest and mean number of truth groups and F1 over queries (column `by`), and the groups reached by all together."""
    per = mapped.groupBy(by).agg(F.countDistinct("group_id").alias("groups"), F.avg("f1").alias("f1"))
    return per.agg(*[f(c).alias(f"{n}_{c}") for c in ("groups", "f1") for n, f in (("min", F.min), ("max", F.max), ("mean", F.avg))]).crossJoin(mapped.agg(F.countDistinct("group_id").alias("overall")))


def timed(run, cap: float = 1e4) -> dict:
    """Seconds of a call that returns a DataFrame, with its rows; a call beyond the cap counts as inf."""
    t = time.perf_counter()
    rows = run().count()
    s = time.perf_counter() - t
    return {"seconds": s if s <= cap else float("inf"), "rows": rows, "status": "ok" if s <= cap else "inf"}


def counter_cost(g: TypedGraph, s) -> dict:
    """Seconds to build the counter table, its rows, and bytes at four per counter."""
    from ..operators.detect import counters

    t = time.perf_counter()
    r = cut(counters(g, s), "counters").agg(F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum(F.size("slack")), F.lit(0)).alias("n")).first()
    return {"counter_seconds": time.perf_counter() - t, "rows": r["rows"], "counter_bytes": 4 * r["n"]}


def index_size(found: DataFrame) -> DataFrame:
    """(query_id, index_rows, index_bytes): probed vertices, each with an id and a round."""
    return found.select("query_id", F.col("probe_size").alias("index_rows"), (F.col("probe_size") * 16).alias("index_bytes"))
