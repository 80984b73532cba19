"""Typed graphs: undirected simple graphs whose vertices have one label each."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .plans.durable import cut, cut_by

#: Codes of vertex types inside ids, so that ids of different tables never meet.
CODES = {c: i + 1 for i, c in enumerate("COPSNRBUKTDLHQXGVMEWI")}


def vertex_id(kind: str, key):
    """id = type code << 48 | key."""
    return (F.lit(CODES[kind] << 48) + key.cast("long")).cast("long")


@dataclass
class TypedGraph:
    """vertices(id, label, key) and edges(src, dst[, elabel]), src < dst, distinct.

    by_src: whether arcs are written in buckets of src, so that sums and joins on src do not move them.
    """

    vertices: DataFrame
    edges: DataFrame
    by_src: bool = False

    @cached_property
    def arcs(self) -> DataFrame:
        """Both directions of every edge, with the labels of both ends; edges get their labels once, then turn."""
        lab = self.vertices.select("id", "label")
        e = self.edges.select("src", "dst").join(lab.select(F.col("id").alias("src"), F.col("label").alias("src_label")), "src")
        e = e.join(lab.select(F.col("id").alias("dst"), F.col("label").alias("dst_label")), "dst")
        names = ["src", "dst", "src_label", "dst_label"]
        turned = [F.struct(*[F.col(c).alias(n) for c, n in zip(cols, names, strict=True)]) for cols in (names, ["dst", "src", "dst_label", "src_label"])]
        return e.select(F.explode(F.array(*turned)).alias("arc")).select(*[f"arc.{n}" for n in names])

    def saved(self) -> "TypedGraph":
        """The same graph with vertices, edges and arcs written once, so that iterations read instead of rebuilding; vertices in buckets of id, arcs in buckets of src."""
        g = TypedGraph(cut_by(self.vertices, "id", "vertices"), cut(self.edges, "edges"), True)
        g.arcs = cut_by(g.arcs, "src", "arcs")
        return g

    def concerned(self, labels) -> "TypedGraph":
        """Only vertices and edges of these labels; a filter on columns of arcs, so it reaches the scan."""
        labels = list(labels)
        g = TypedGraph(self.vertices.where(F.col("label").isin(labels)), self.edges, self.by_src)
        g.arcs = self.arcs.where(F.col("src_label").isin(labels) & F.col("dst_label").isin(labels))
        return g

    def induced(self, members: DataFrame) -> "TypedGraph":
        """The graph on the ids of members."""
        ids = members.select("id").distinct()
        g = TypedGraph(self.vertices.join(ids, "id", "left_semi"), self.edges.join(ids, self.edges["src"] == ids["id"], "left_semi").join(ids, self.edges["dst"] == ids["id"], "left_semi"))
        g.arcs = self.arcs.join(ids, self.arcs["src"] == ids["id"], "left_semi").join(ids, self.arcs["dst"] == ids["id"], "left_semi")
        return g

    def homogenised(self) -> "TypedGraph":
        """All labels become one."""
        g = TypedGraph(self.vertices.withColumn("label", F.lit("*")), self.edges, self.by_src)
        g.arcs = self.arcs.withColumns({"src_label": F.lit("*"), "dst_label": F.lit("*")})
        return g


def simple_edges(pairs: DataFrame, a: str = "a", b: str = "b", extra=()) -> DataFrame:
    """Pairs as edges: smaller id first, no loops, no repeats."""
    return pairs.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), *extra).where("src <> dst").distinct()
