"""Rule sets, query vertices, changes and truth groups, all from integer hashes, so that any SQL engine draws the same."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import TypedGraph
from .rules import Rule, RuleSet

#: Fixed values of the linear hash.
A, B, M = 7919, 104729, 1_000_003


def spot(a: int, b: int, seed: int) -> int:
    return (a * A + b * B + seed) % M


def gen_rules(labels, avg_card: int, seed: int = 0, equal: bool = False) -> RuleSet:
    """Rules over all ordered pairs of the labels with a mean cardinality near avg_card: every label deals out its cardinality one by one over the pairs.

    equal: every label has cardinality avg_card; otherwise labels differ by up to half of it and balance out.
    """
    labels = sorted(labels)
    n, out = len(labels), []
    for i, x in enumerate(labels):
        card = avg_card
        if not equal:
            step = spot(i // 2, avg_card, seed) % (avg_card // 2 + 1)
            card += step if i % 2 else -step if i + 1 < n or n % 2 == 0 else 0
        ks = [0] * n
        for j in range(max(card, 1)):
            ks[spot(i * 31 + j, avg_card * 17 + i, seed * 101 + j) % n] += 1
        out += [Rule(x, y, k) for y, k in zip(labels, ks, strict=True) if k]
    return RuleSet(out, labels)


def hashed(a, b, seed: int):
    return F.pmod(a * A + b * B + F.lit(seed), F.lit(M))


def pick_query(ids: DataFrame, seed: int = 0, n: int = 1) -> DataFrame:
    """(query_id, q): the n vertices of least hash; ids has id and key."""
    return ids.select("id", "key").orderBy(hashed(F.col("key"), F.lit(0), seed), "key").limit(n).select(F.col("key").alias("query_id"), F.col("id").alias("q"))


def gen_changes(g: TypedGraph, share: float, seed: int = 0) -> DataFrame:
    """(op, src, dst): share/2 of the edges deleted, as many insertions between vertices that are not adjacent.

    Insertions are drawn as in a congruential walk over pairs: candidate i joins the vertices of
    ranks h(i) and h'(i), with more candidates than needed, so no pair space is scanned.
    """
    e = g.edges.select("src", "dst")
    n = int(e.count() * share / 2)
    mask = F.lit((1 << 48) - 1)
    key = lambda c: F.col(c).bitwiseAND(mask)
    dels = e.orderBy(hashed(key("src"), key("dst"), seed), "src", "dst").limit(n).withColumn("op", F.lit("del"))
    v = g.vertices.join(e.select(F.explode(F.array("src", "dst")).alias("id")).distinct(), "id", "left_semi")
    ranked = v.select("id", "key").orderBy("id")
    count = ranked.count()
    spark = e.sparkSession
    from pyspark.sql.window import Window

    # ranks by id: bucketed by range so that no single task numbers all vertices
    r = ranked.repartitionByRange(8, "id").withColumn("part", F.spark_partition_id())
    sizes = r.groupBy("part").agg(F.count(F.lit(1)).alias("n")).select("part", (F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")).alias("before"))
    rank = r.withColumn("row", F.row_number().over(Window.partitionBy("part").orderBy("id"))).join(sizes, "part").select((F.col("row") + F.col("before") - 1).alias("rank"), "id")
    c = spark.range(4 * n + 16).select("id", F.pmod(F.col("id") * A + F.lit(seed), F.lit(count)).alias("x"), F.pmod(F.col("id") * B + F.floor(F.col("id") / F.lit(count)) * A + F.lit(seed * 7 + 1), F.lit(count)).alias("y")).where("x <> y")
    p = c.join(rank.select(F.col("rank").alias("x"), F.col("id").alias("a")), "x").join(rank.select(F.col("rank").alias("y"), F.col("id").alias("b")), "y")
    p = p.select("id", F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).groupBy("src", "dst").agg(F.min("id").alias("id"))
    adds = p.join(e, ["src", "dst"], "left_anti").orderBy("id").limit(n).select("src", "dst", F.lit("add").alias("op"))
    return dels.select("op", "src", "dst").unionByName(adds.select("op", "src", "dst"))


def changed(g: TypedGraph, changes: DataFrame) -> TypedGraph:
    """The graph after a batch: all insertions, then all deletions."""
    adds, dels = changes.where("op = 'add'").select("src", "dst"), changes.where("op = 'del'").select("src", "dst")
    return TypedGraph(g.vertices, g.edges.select("src", "dst").unionByName(adds).distinct().join(dels, ["src", "dst"], "left_anti"))


def truth_groups(spark, sf_dir: str, status: str = "F", priority: str = "1-URGENT", least: int = 6) -> DataFrame:
    """(group_id, id): the parts of every order with at least `least` different ones."""
    from .model import vertex_id
    from .sources.builders import read

    o = read(spark, sf_dir, "orders").where((F.col("o_orderstatus") == status) & (F.col("o_orderpriority") == priority)).select(F.col("o_orderkey").alias("l_orderkey"))
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(o, "l_orderkey", "left_semi").distinct()
    big = li.groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
    return li.join(big, "l_orderkey", "left_semi").select(F.col("l_orderkey").alias("group_id"), vertex_id("P", F.col("l_partkey")).alias("id"))
