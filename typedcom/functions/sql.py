"""The engine from SQL, for graphs that fit one task per partition of the table argument."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..rules import RuleSet

ROW = "community_id bigint, id bigint, label string"


def _communities(mode: str):
    """The class of a table function over arcs (src, dst, src_label, dst_label) and rules as text."""
    from ..plans.remote import ROOT

    class Communities:
        def __init__(self):
            self.label, self.adj, self.rules, self.q = {}, {}, "", None

        def eval(self, row, rules: str, q: int = -1):
            self.rules, self.q = rules, q
            self.label[row["src"]], self.label[row["dst"]] = row["src_label"], row["dst_label"]
            self.adj.setdefault(row["src"], []).append(row["dst"])

        def terminate(self):
            import sys

            if ROOT not in sys.path:
                sys.path.append(ROOT)
            from typedcom.operators import kernels as k
            from typedcom.rules import RuleSet

            s = RuleSet.of(self.rules)
            g = k.Graph(self.label, self.adj, s.rows(), s.concerned)
            if mode == "detect":
                for v, c in k.component_ids(g, k.survivors(g, g.label)).items():
                    yield c, v, g.label[v]
            elif self.q in g.label:
                search = k.Search(g, self.q)
                search.run()
                found = sorted(search.answer())
                for v in found:
                    yield found[0], v, g.label[v]

    return Communities


def register(spark: SparkSession) -> None:
    """rule_communities(TABLE(arcs), 'A>B 2, B>A 1') and rule_search(TABLE(arcs), rules, q) for SQL; PARTITION BY runs one graph per key."""
    spark.udtf.register("rule_communities", udtf(_communities("detect"), returnType=ROW))
    spark.udtf.register("rule_search", udtf(_communities("search"), returnType=ROW))


def text_of(s: RuleSet) -> str:
    """Rules as the text that the functions take."""
    return ", ".join(f"{a}>{b} {k}" for a, b, k in s.rows())
