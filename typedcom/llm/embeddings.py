"""Near duplicates of vectors by a forest of random-projection trees with spill.

Equal vectors of a label are one vector with a count.  Every tree splits the vectors of each label
at medians along random directions, level by level; vectors within a margin of the median go to both
sides, those nearest to it first and SPILL of the node at most, so that a near pair is rarely parted
by one tree and hardly ever by all, and the rows of a level are at most 1 + SPILL times those of the
one before.  Medians are grouped aggregates over all vectors, each level is one job for all nodes of
all trees, and only nodes that are still too large go on.  A node whose vectors mostly lie within the
margin is one cluster, nearly all of whose pairs are links that have to be counted: it stays whole.

In a leaf all pairs are compared in blocks, a pair of blocks per task group, by matrix products in double precision; no pair is a row.
A pair may meet in several leaves, of one tree or of many: it is counted only in the first leaf that
holds both, which each vector's list of leaves tells.  From each block come link counts, summed per
vector, and edges of a spanning forest of the links, joined into components.

Vectors that are null, zero, or hold null or non-finite components, and vectors without a label,
link with nothing.  Vectors of different lengths are not compared.  A repeated row is another vector.
An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..plans.durable import cut, drop
from ..plans.remote import task

COSINE, TREES, DEPTH, LEAF, BLOCK, MARGIN, SPILL, SEED = 0.93, 6, 24, 256, 384, 0.24, 0.12, 3


#: Nodes that are sent to all workers at most: some 60 bytes each.
SENT = 100_000


def unit(v: np.ndarray) -> np.ndarray:
    v = v.astype(np.float64)
    return v / np.linalg.norm(v, axis=1, keepdims=True)


def projections_of(batches, trees: int, depth: int, seed: int):
    """Worker: per vector and tree, its projections on that tree's direction of each level, in units of 1 / sqrt(length)."""
    for b in batches:
        group, vec = b.column(0), b.column(1)
        vectors = vec.to_pylist()
        by: dict[int, list[int]] = {}
        for i, v in enumerate(vectors):
            by.setdefault(len(v), []).append(i)
        for n, own in by.items():
            directions = np.random.default_rng([seed, n]).normal(0, 1, (n, trees * depth))
            p = unit(np.array([vectors[i] for i in own])) @ directions
            did = np.repeat(group.take(pa.array(own)).to_numpy(zero_copy_only=False), trees)
            space = b.column(2).take(pa.array(np.repeat(own, trees)))
            p = p.reshape(-1, depth).astype(np.float32)
            yield pa.RecordBatch.from_arrays([pa.array(did), space, pa.array(np.tile(np.arange(trees, dtype=np.int32), len(own))), pa.ListArray.from_arrays(np.arange(0, len(p) * depth + 1, depth, dtype=np.int32), pa.array(p.ravel()))], ["did", "space", "tree", "p"])


def leaves(vectors: DataFrame, trees: int = TREES, depth: int = DEPTH, leaf: int = LEAF, margin: float = MARGIN, spill: float = SPILL, seed: int = SEED) -> DataFrame:
    """Rows (space, tree, node, did, n): the leaves of each vector and how many vectors a leaf has."""
    rows = vectors.select("did", "vec", "space").mapInArrow(task("typedcom.llm.embeddings:projections_of", trees, depth, seed), "did long, space string, tree int, p array<float>")
    live, done = cut(rows.withColumn("node", F.lit(1).cast("long")), "tree"), []
    key = ["space", "tree", "node"]
    for level in range(depth):
        at = F.col("p")[level]
        size = live.groupBy(*key).agg(F.count(F.lit(1)).alias("n"), F.percentile_approx(at, [0.25, 0.5 - spill / 2, 0.5, 0.5 + spill / 2, 0.75], 1000).alias("q"))
        split = (F.col("n") > leaf) & (F.col("q")[4] - F.col("q")[0] > 2 * margin) if level < depth - 1 else F.lit(False)
        size = cut(size.select(*key, "n", F.when(split, F.col("q")[2]).alias("cut"), F.col("q")[1].alias("low"), F.col("q")[3].alias("high")), "nodes")
        few = size.limit(SENT + 1).count() <= SENT  # nodes of a checked number go to all workers, as a node may hold most rows
        if not size.where("cut is not null").take(1):
            done.append(cut(live.join(F.broadcast(size) if few else size, key).select(*key, "did", "n"), "leaf"))
            drop(live)
            break
        joined = live.join(F.broadcast(size) if few else size, key)
        done.append(cut(joined.where("cut is null").select(*key, "did", "n"), "leaf"))
        sides = F.filter(F.array(F.when(at <= F.least(F.col("cut") + margin, F.greatest("cut", "high")), F.col("node") * 2), F.when(at > F.greatest(F.col("cut") - margin, F.least("cut", "low")), F.col("node") * 2 + 1)), lambda x: x.isNotNull())
        before = live
        live = cut(joined.where("cut is not null").select("did", "space", "tree", "p", F.explode(sides).alias("node")), "tree")
        drop(before)
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out


def links_of(pdf: pd.DataFrame, cosine: float) -> pd.DataFrame:
    """Worker: one pair of blocks of a leaf.  Rows did (or edge ends a, b) and links."""
    key, left, right = pdf["leaf"].iloc[0], pdf["i"].iloc[0], pdf["j"].iloc[0]
    pdf = pdf.sort_values(["block", "did"])
    did, times = pdf["did"].to_numpy(), pdf["times"].to_numpy(np.int64)
    x = unit(np.stack(pdf["vec"].to_numpy()))
    m = int((pdf["block"] == left).sum()) if left != right else len(pdf)
    rows, cols = (slice(0, m), slice(m, None)) if left != right else (slice(None), slice(None))
    out_did, out_links, out_a, out_b = [], [], [], []
    near = x[rows] @ x[cols].T >= cosine
    if left == right:
        np.fill_diagonal(near, False)
    if near.any():
        # leaves before this one that hold several of these vectors
        earlier = pdf["leaves"].map(lambda v: [k for k in v if k < key])
        flat = np.concatenate([np.asarray(v, dtype=np.int64) for v in earlier]) if len(earlier) else np.zeros(0, np.int64)
        names, where = np.unique(flat, return_inverse=True)
        owner = np.repeat(np.arange(len(pdf)), earlier.map(len).to_numpy())
        new = near.copy()
        for k in range(0, len(names), 1024):
            part = (where >= k) & (where < k + 1024)
            held = np.zeros((len(pdf), min(1024, len(names) - k)), np.float32)
            held[owner[part], where[part] - k] = 1
            new &= ~(held[rows] @ held[cols].T > 0)
        count = np.zeros(len(pdf), np.int64)
        count[rows] += new @ times[cols]
        if left != right:
            count[cols] += new.T @ times[rows]
        some = np.flatnonzero(count)
        out_did, out_links = did[some].tolist(), count[some].tolist()
        # least vector reachable inside the block pair
        a, b = np.nonzero(near)
        if left != right:
            b = b + m
        root = np.arange(len(pdf))
        while True:
            low = root.copy()
            np.minimum.at(low, a, root[b])
            np.minimum.at(low, b, root[a])
            low = low[low]
            if (low == root).all():
                break
            root = low
        moved = np.flatnonzero(root != np.arange(len(pdf)))
        out_a, out_b = did[moved].tolist(), did[root[moved]].tolist()
    n, e = len(out_did), len(out_a)
    return pd.DataFrame({"did": pd.array(out_did + [None] * e, "Int64"), "links": pd.array(out_links + [None] * e, "Int64"), "a": pd.array([None] * n + out_a, "Int64"), "b": pd.array([None] * n + out_b, "Int64")})


def near_duplicates(vectors: DataFrame, cosine: float = COSINE, trees: int = TREES, leaf: int = LEAF, block: int = BLOCK) -> DataFrame:
    """One row per vector: vec_id, n_links, component_id, kept."""
    kind = "array<float>" if vectors.schema["embedding"].dataType.simpleString() == "array<float>" else "array<double>"  # exact either way; workers compare in double
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("string").alias("label"), F.col("embedding").cast(kind).alias("vec"))
    finite = F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    sound = F.coalesce(F.col("label").isNotNull() & F.col("vec_id").isNotNull() & finite & F.exists("vec", lambda x: x != 0), F.lit(False))
    v = v.withColumn("sound", sound).withColumn("space", F.concat_ws(":", F.size("vec").cast("string"), "label"))
    good = v.where("sound")
    one = cut(good.groupBy("space", "vec").agg(F.min("vec_id").alias("did"), F.count(F.lit(1)).alias("times")), "vectors")
    held = cut(leaves(one, trees, leaf=leaf).withColumn("leaf", F.xxhash64("space", "tree", "node")), "leaves")
    lists = held.groupBy("did").agg(F.sort_array(F.collect_list("leaf")).alias("leaves"))  # trees times spill
    whole = one.select("did", "vec", "times").join(lists, "did")
    blocks = F.ceil(F.col("n") / block).cast("int")
    placed = held.where("n > 1").withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("did"), F.col("blocks")).cast("int"))
    pairs = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda k: F.struct(F.least("block", k).alias("i"), F.greatest("block", k).alias("j")))
    work = placed.select("leaf", "did", "block", F.explode(pairs).alias("ij")).select("leaf", "did", "block", "ij.i", "ij.j").join(whole, "did")
    found = cut(work.groupBy("leaf", "i", "j").applyInPandas(task("typedcom.llm.embeddings:links_of", cosine), "did long, links long, a long, b long"), "links")
    count = found.where("did is not null").groupBy("did").agg(F.sum("links").alias("links"))
    joined = components(found.where("a is not null"), "a", "b")
    told = one.join(count, "did", "left").join(joined, one["did"] == joined["id"], "left").select("space", "vec", (F.coalesce("links", F.lit(0)) + F.col("times") - 1).alias("n_links"), F.coalesce("component_id", "did").alias("component_id"))
    linked = good.select("vec_id", "space", "vec").join(told, ["space", "vec"]).select("vec_id", "n_links", "component_id")
    alone = v.where("not sound").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).select("vec_id", "n_links", "component_id", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)).alias("kept"))


SQL = """
WITH RECURSIVE v AS (SELECT row_number() OVER () AS r, vec_id, label, embedding::DOUBLE[] AS e FROM embeddings),
g AS (SELECT *, sqrt(list_sum(list_transform(e, lambda x: x * x))) AS norm FROM v WHERE label IS NOT NULL AND e IS NOT NULL AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0),
l AS (SELECT a.r AS ra, a.vec_id AS a, b.vec_id AS b FROM g a JOIN g b ON a.label = b.label AND a.r <> b.r AND len(a.e) = len(b.e) AND list_inner_product(a.e, b.e) / (a.norm * b.norm) >= 0.93),
t(id, low) AS (SELECT vec_id, vec_id FROM v UNION SELECT l.a, t.low FROM t JOIN l ON l.b = t.id)
SELECT v.vec_id, (SELECT count(*) FROM l WHERE l.ra = v.r) AS n_links, c.low AS component_id, v.vec_id = c.low AS kept
FROM v JOIN (SELECT id, min(low) AS low FROM t GROUP BY id) c ON c.id = v.vec_id
"""
