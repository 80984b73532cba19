"""Mixing sources to target weights with exact budgets, in DataFrame operations only.

Each document gets a key from a hash of its id, uniform in 32 bits (of its text, where it has no id).
Inside a source, equal ranges of that key are buckets of nearly equal size, and SPAN buckets are a
block; sums of blocks, of buckets inside a block and of documents inside a bucket give every document
the number of words before it in the shuffled source.  A source is then read as many whole times as
fit in its budget, and its last round is cut at the exact word, so the words taken from it are its
rounded target.

Nulls: null texts have size 0; documents of a null source form a source of their own, last in
order.  Repeated rows count each; they have one place in the order and are cut one by one.  Ties of the
key go by id, then size.  An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.durable import cut
from .common import word_count

WEIGHTS, SHARE, MOST, SEED, BUCKET_ROWS, SPAN = (5, 2, 1), 1.5, 2.0, "mix-1", 2_000, 2_000


def shuffle_key(doc_id, text):
    """Uniform in [0, 2^32): the first 8 hex digits of an MD5, which any SQL engine can follow."""
    own = F.coalesce(doc_id.cast("string"), F.concat(F.lit("null:"), F.md5(F.coalesce(text.cast("string"), F.lit("")))))
    return F.conv(F.substring(F.md5(F.concat(F.lit(SEED), own)), 1, 8), 16, 10).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """A row per source: source, source_size, target.  `sizes` has source and size per document.

    Targets are weight * level, stopped at most * source_size, where the level makes them sum to
    share * all.  Sources by rising most * source_size / weight are stopped in that order, so the
    level is that of the first one which stays below its stop.  One row per source reaches the
    window, after aggregation.
    """
    s = sizes.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"))
    nth = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    s = s.withColumn("w", F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(nth, F.lit(len(weights))) + 1).cast("int")))
    s = s.withColumn("stop", F.lit(most) * F.col("source_size")).withColumn("ratio", F.col("stop") / F.col("w"))
    up = Window.orderBy("ratio", F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy()
    s = s.withColumn("k", F.row_number().over(Window.orderBy("ratio", F.col("source").asc_nulls_last())))
    s = s.withColumn("level", (F.sum(F.col("source_size")).over(whole) * share - (F.sum("stop").over(up) - F.col("stop"))) / (F.sum("w").over(whole) - F.sum("w").over(up) + F.col("w")))
    s = s.withColumn("level", F.min_by(F.when(F.col("level") <= F.col("ratio"), F.col("level")), F.when(F.col("level") <= F.col("ratio"), F.col("k"))).over(whole))
    return s.select("source", "source_size", F.coalesce(F.least(F.col("w") * F.col("level"), F.col("stop")), F.col("stop")).alias("target"))


def mix(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, taken, and key, its place in the shuffled order."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), word_count(F.col("text")).alias("size"), shuffle_key(F.col("doc_id").cast("long"), F.col("text")).alias("key"))
    d = cut(d, "sizes")
    b = max(1, -(-d.count() // BUCKET_ROWS))
    d = d.withColumn("bucket", F.floor(F.col("key") * b / float(2**32)).cast("long")).withColumn("null_source", F.col("source").isNull()).withColumn("named", F.coalesce("source", F.lit("")))
    key = ["null_source", "named"]
    before = d.groupBy(*key, "bucket").agg(F.sum("size").alias("n")).withColumn("block", F.floor(F.col("bucket") / SPAN))
    running = lambda by, order: F.sum("n").over(Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")
    blocks = before.groupBy(*key, "block").agg(F.sum("n").alias("n"))  # a row per SPAN * BUCKET_ROWS documents
    blocks = blocks.select(*key, "block", running(key, "block").alias("earlier"))
    before = before.withColumn("inner", running([*key, "block"], "bucket")).join(blocks, [*key, "block"]).select(*key, "bucket", (F.col("inner") + F.col("earlier")).alias("before"))
    goal = targets(d, weights, share, most).select(F.col("source").isNull().alias("null_source"), F.coalesce("source", F.lit("")).alias("named"), "source_size", "target")
    before = before.join(goal, key)
    inside = F.sum("size").over(Window.partitionBy(*key, "bucket").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    d = d.withColumn("inside", inside).join(before, [*key, "bucket"])
    rounds = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    d = d.withColumn("rounds", rounds.cast("long")).withColumn("rest", F.round(F.col("target") - F.col("rounds") * F.col("source_size")).cast("long"))
    last = F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - F.col("before") - F.col("inside")))
    return d.select("doc_id", "source", "size", "source_size", "target", (F.col("rounds") * F.col("size") + last).cast("long").alias("taken"), "key", "rounds", last.cast("long").alias("last"))


def repeat(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """The documents, each as often as the mix takes it: once for each whole round and once if it comes no later than the cut of the last one.

    As documents are in order of key and id, a source's cut is one place in that order: only a row
    per source meets the texts, and they are not shuffled.
    """
    m = mix(docs, weights, share, most)
    edges = cut(m.groupBy("source").agg(F.max("rounds").alias("rounds"), F.max(F.when(F.col("last") > 0, F.struct("key", "doc_id"))).alias("edge")), "cuts").alias("m")
    d, doc_id = docs.alias("d"), F.col("d.doc_id").cast("long")
    last = F.coalesce(F.struct(shuffle_key(doc_id, F.col("d.text")).alias("key"), doc_id.alias("doc_id")) <= F.col("m.edge"), F.lit(False))
    times = F.col("m.rounds") + last.cast("long")
    return d.join(edges, F.col("d.source").cast("string").eqNullSafe(F.col("m.source"))).withColumn("m.n", F.explode(F.when(times > 0, F.sequence(F.lit(1).cast("long"), times)))).select("d.*")


SIZE = "coalesce(len(regexp_extract_all(text, '[^ \\t\\n\\x0B\\f\\r]+')), 0)"
SQL = f"""
WITH d AS (SELECT doc_id, source, {SIZE}::BIGINT AS size,
      ('0x' || substr(md5('{SEED}' || coalesce(doc_id::VARCHAR, 'null:' || md5(coalesce(text, '')))), 1, 8))::BIGINT AS key FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, [5.0, 2.0, 1.0][1 + (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3]::DOUBLE AS w FROM d GROUP BY source),
r AS (SELECT *, 2.0 * source_size AS stop, row_number() OVER (ORDER BY 2.0 * source_size / w, source ASC NULLS LAST) AS k FROM s),
l AS (SELECT *, ((SELECT sum(source_size) FROM s) * 1.5::DOUBLE - coalesce((SELECT sum(p.stop) FROM r p WHERE p.k < r.k), 0)) / (SELECT sum(p.w) FROM r p WHERE p.k >= r.k) AS level FROM r),
g AS (SELECT source, source_size, least(w * (SELECT arg_min(level, k) FROM l WHERE level <= stop / w), stop)::DOUBLE AS target FROM l),
p AS (SELECT d.doc_id, d.size, g.source_size, g.target, sum(d.size) OVER (PARTITION BY d.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - d.size AS before,
      CASE WHEN g.source_size > 0 THEN floor(g.target / g.source_size) ELSE 0 END AS rounds FROM d JOIN g ON d.source IS NOT DISTINCT FROM g.source)
SELECT doc_id, size, source_size, target,
  (rounds * size + greatest(0, least(size, round(target - rounds * source_size) - before)))::BIGINT AS taken FROM p
"""
