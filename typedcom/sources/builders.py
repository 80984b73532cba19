"""Typed graphs from the given tables.

Each builder is a set of joins on keys; only the columns it names are read.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.nearest import table_of
from ..model import TypedGraph, simple_edges, vertex_id
from ..plans.remote import task


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{table}.parquet")


def _vertices(parts) -> DataFrame:
    """parts: (frame, type, key column, label)."""
    frames = [f.select(vertex_id(kind, F.col(key)).alias("id"), (F.lit(label) if isinstance(label, str) else label).alias("label"), F.col(key).cast("long").alias("key")) for f, kind, key, label in parts]
    return reduce(DataFrame.unionByName, frames)


def _pairs(parts) -> DataFrame:
    """parts: (frame, type, column, type, column)."""
    frames = [f.select(vertex_id(k1, F.col(c1)).alias("a"), vertex_id(k2, F.col(c2)).alias("b")) for f, k1, c1, k2, c2 in parts]
    return simple_edges(reduce(DataFrame.unionByName, frames))


def trade(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Customers, orders, parts, suppliers, nations and regions, joined by the foreign keys."""
    t = {n: read(spark, sf_dir, n) for n in ("customer", "orders", "part", "supplier", "nation", "region", "lineitem")}
    v = _vertices([(t["customer"], "C", "c_custkey", "C"), (t["orders"], "O", "o_orderkey", "O"), (t["part"], "P", "p_partkey", "P"), (t["supplier"], "S", "s_suppkey", "S"), (t["nation"], "N", "n_nationkey", "N"), (t["region"], "R", "r_regionkey", "R")])
    li = t["lineitem"]
    e = _pairs([(t["orders"], "C", "o_custkey", "O", "o_orderkey"), (li, "O", "l_orderkey", "P", "l_partkey"), (li, "O", "l_orderkey", "S", "l_suppkey"), (li, "P", "l_partkey", "S", "l_suppkey"), (t["customer"], "C", "c_custkey", "N", "c_nationkey"), (t["supplier"], "S", "s_suppkey", "N", "s_nationkey"), (t["nation"], "N", "n_nationkey", "R", "n_regionkey")])
    return TypedGraph(v, _inside(e, v))


def _inside(e: DataFrame, v: DataFrame) -> DataFrame:
    """Edges whose ends both exist."""
    ids = v.select("id")
    return e.join(ids, e["src"] == ids["id"], "left_semi").join(ids, e["dst"] == ids["id"], "left_semi")


def copurchase(spark: SparkSession, sf_dir: str, times: int = 2, label: str = "p_type", status: str | None = None, priority: str | None = None) -> TypedGraph:
    """Parts bought together in at least `times` orders; label p_type (first word) or p_brand."""
    part = read(spark, sf_dir, "part")
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    if status or priority:
        o = read(spark, sf_dir, "orders")
        o = o.where(F.col("o_orderstatus") == status) if status else o
        o = o.where(F.col("o_orderpriority") == priority) if priority else o
        li = li.join(o.select(F.col("o_orderkey").alias("l_orderkey")), "l_orderkey", "left_semi")
    li = li.distinct()
    a, b = li.select("l_orderkey", F.col("l_partkey").alias("x")), li.select("l_orderkey", F.col("l_partkey").alias("y"))
    pairs = a.join(b, "l_orderkey").where("x < y").groupBy("x", "y").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= times)
    return TypedGraph(_vertices([(part, "P", "p_partkey", F.col(label))]), simple_edges(pairs.select(vertex_id("P", F.col("x")).alias("a"), vertex_id("P", F.col("y")).alias("b"))))


def brand_key(brand):
    """A number for each brand: its digits."""
    return F.regexp_extract(brand, "([0-9]+)", 1).cast("long")


def market(spark: SparkSession, sf_dir: str, status: str | None = "F", until: str | None = None) -> TypedGraph:
    """Customers, parts, suppliers and brands: bought, supplied, made; by orders of a status, and before a day."""
    part, o, li = read(spark, sf_dir, "part").withColumn("b", brand_key(F.col("p_brand"))), read(spark, sf_dir, "orders"), read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    o = o.where(F.col("o_orderdate") < F.to_timestamp_ntz(F.lit(f"{until} 00:00:00"))) if until else o
    o = (o.where(F.col("o_orderstatus") == status) if status else o).select("o_orderkey", "o_custkey")
    bought = li.join(o, li["l_orderkey"] == o["o_orderkey"])
    v = _vertices([(read(spark, sf_dir, "customer"), "C", "c_custkey", "C"), (part, "P", "p_partkey", "P"), (read(spark, sf_dir, "supplier"), "S", "s_suppkey", "S"), (part.select("b").distinct(), "B", "b", "B")])
    e = _pairs([(bought, "C", "o_custkey", "P", "l_partkey"), (bought, "S", "l_suppkey", "P", "l_partkey"), (part, "B", "b", "P", "p_partkey")])
    return TypedGraph(v, _inside(e, v))


def event_keys(events: DataFrame) -> DataFrame:
    """Events with k, the number in props, and t, a number for the event type."""
    return events.withColumn("k", F.get_json_object("props", "$.k").cast("long")).withColumn("t", F.conv(F.substring(F.md5("event_type"), 1, 8), 16, 10).cast("long"))


def activity(spark: SparkSession, sf_dir: str, kind: str | None = None) -> TypedGraph:
    """Users, keys and event types that occur together in an event."""
    e = event_keys(read(spark, sf_dir, "events"))
    e = e.where(F.col("event_type") == kind) if kind else e
    v = _vertices([(e.select("user_id").distinct(), "U", "user_id", "U"), (e.select("k").distinct().where("k is not null"), "K", "k", "K"), (e.select("t").distinct(), "T", "t", "T")])
    return TypedGraph(v, _pairs([(e.where("k is not null"), "U", "user_id", "K", "k"), (e, "U", "user_id", "T", "t"), (e.where("k is not null"), "K", "k", "T", "t")]))


def vectors(spark: SparkSession, sf_dir: str, top: int = 5) -> TypedGraph:
    """Vectors with edges to the `top` nearest by cosine; ties by id.  For small tables: all pairs are compared, in blocks, with the broadcast table, whose size is checked."""
    t = read(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", F.col("label").cast("string").alias("label"))
    near = knn(t, top)
    return TypedGraph(_vertices([(t, "V", "vec_id", F.col("label"))]), simple_edges(near.select(vertex_id("V", F.col("u")).alias("a"), vertex_id("V", F.col("v")).alias("b"))))


#: Rows of a table that is sent to all workers to be compared with itself.
KNN_ROWS = 60_000


def knn(t: DataFrame, top: int) -> DataFrame:
    """(u, v, rank): the nearest other vectors of each, by cosine rounded to 9 digits, then id; for tables of up to KNN_ROWS."""
    if t.limit(KNN_ROWS + 1).count() > KNN_ROWS:
        raise ValueError("all pairs are compared: take the projection forest for more vectors")
    spark = t.sparkSession
    rows = t.select("vec_id", "embedding").toArrow().combine_chunks()  # checked size
    made = table_of(rows["vec_id"].to_numpy(), rows["embedding"].combine_chunks())
    if not len(made[0]):
        return spark.createDataFrame([], "u long, v long, rank int")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return spark.range(0, len(made[0]), 1, parts).select(F.col("id").alias("place")).mapInPandas(task("typedcom.functions.nearest:near_rows", spark.sparkContext.broadcast(made), top), "u long, v long, rank int")


def name_key(name):
    """A 48-bit number for a name, alike in any SQL engine."""
    return F.conv(F.substring(F.md5(name), 1, 11), 16, 10).cast("long")


def corpus(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Documents with their language, source and, where labelled, quality and toxicity class."""
    d = read(spark, sf_dir, "documents").select("doc_id", name_key(F.col("lang")).alias("l"), name_key(F.col("source")).alias("h"))
    y = read(spark, sf_dir, "labels")
    v = _vertices([(d, "D", "doc_id", "D"), (d.select("l").distinct(), "L", "l", "L"), (d.select("h").distinct(), "H", "h", "H"), (y.select("quality").distinct(), "Q", "quality", "Q"), (y.select("toxic").distinct(), "X", "toxic", "X")])
    e = _pairs([(d, "D", "doc_id", "L", "l"), (d, "D", "doc_id", "H", "h"), (y, "D", "doc_id", "Q", "quality"), (y, "D", "doc_id", "X", "toxic")])
    return TypedGraph(v, _inside(e, v))


def union(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """All of the above networks as one, with pages by host, messages of conversations, and users joined to the customers they are."""
    g = [trade(spark, sf_dir), activity(spark, sf_dir), corpus(spark, sf_dir)]
    pages = read(spark, sf_dir, "pages").select("page_id", name_key(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1)).alias("g"))
    msg = read(spark, sf_dir, "conversations").select("conv_id", (F.col("conv_id") * 1000 + F.col("turn")).alias("m"), name_key(F.col("role")).alias("i"))
    users = read(spark, sf_dir, "events").select("user_id").distinct()
    v = _vertices([(pages, "E", "page_id", "E"), (pages.select("g").distinct(), "G", "g", "G"), (msg.select("conv_id").distinct(), "W", "conv_id", "W"), (msg, "M", "m", "M"), (msg.select("i").distinct(), "I", "i", "I")])
    e = _pairs([(pages, "E", "page_id", "G", "g"), (msg, "W", "conv_id", "M", "m"), (msg, "M", "m", "I", "i"), (users, "U", "user_id", "C", "user_id")])
    vs = reduce(DataFrame.unionByName, [x.vertices for x in g] + [v])
    return TypedGraph(vs, reduce(DataFrame.unionByName, [x.edges for x in g] + [e]).distinct())


def synthetic(spark: SparkSession, n: int = 10_000, degree: int = 20, labels: int = 20, seed: int = 1) -> TypedGraph:
    """Power-law graph from integer arithmetic: edge j joins two ends drawn with density ~ 1/sqrt(rank), labels with ~ 1/sqrt too."""
    def spot(i, salt: int):  # a multiplicative hash in [0, 2^20)
        return F.pmod(F.floor(F.pmod(i * F.lit(1_103_515_245) + F.lit(12_345 + salt * 7_919 + seed * 104_729), F.lit(2_147_483_647)) / 2), F.lit(1 << 20))

    def skewed(i, salt: int, m: int):  # floor(m * u^2): rank r has density ~ 1 / sqrt(r)
        u = spot(i, salt)
        return F.floor(u * u / F.lit(float(1 << 40)) * m).cast("long")

    v = spark.range(n).select(F.col("id"), F.concat(F.lit("L"), skewed(F.col("id"), 3, labels)).alias("label"), F.col("id").alias("key"))
    e = spark.range(n * degree // 2).select(skewed(F.col("id"), 1, n).alias("a"), F.pmod(spot(F.col("id"), 2) * 37 + F.col("id"), F.lit(n)).alias("b"))
    return TypedGraph(v, simple_edges(e))


def from_files(spark: SparkSession, vertices: str, edges: str, fmt: str = "parquet", **options) -> TypedGraph:
    """A graph from vertex and edge files (parquet, csv or json) with columns id, label[, key] and src, dst."""
    v = spark.read.format(fmt).options(**options).schema("id long, label string, key long").load(vertices)
    e = spark.read.format(fmt).options(**options).schema("src long, dst long").load(edges)
    return TypedGraph(v.withColumn("key", F.coalesce("key", "id")), simple_edges(e, "src", "dst"))
