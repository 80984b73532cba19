"""Where graphs and results go: partitioned and bucketed Parquet."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..model import TypedGraph


def write_arcs(g: TypedGraph, path: str, mode: str = "errorifexists") -> None:
    """Arcs in folders by label pair: a rule set reads only the pairs it names."""
    g.arcs.repartition("src_label", "dst_label", "src").write.mode(mode).partitionBy("src_label", "dst_label").parquet(path)


def save_arcs(g: TypedGraph, table: str, buckets: int = 64, mode: str = "errorifexists") -> None:
    """Arcs as a table bucketed and sorted by src, so that joins on src need no exchange of arcs."""
    g.arcs.write.mode(mode).bucketBy(buckets, "src").sortBy("src").saveAsTable(table)


def load_arcs(g: TypedGraph, arcs: DataFrame) -> TypedGraph:
    """The graph with arcs read from a table or folder."""
    out = TypedGraph(g.vertices, g.edges)
    out.arcs = arcs
    return out


def write_communities(communities: DataFrame, path: str, mode: str = "errorifexists") -> None:
    communities.write.mode(mode).parquet(path)
