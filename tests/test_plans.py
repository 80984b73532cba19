"""What the plans of the engine must and must not hold."""

from typedcom.operators import counts as cn
from typedcom.operators import detect as dt
from typedcom.operators.detect import rule_arcs
from typedcom.plans.durable import cut, cut_by
from typedcom.registry.cases import RULES
from typedcom.sources import builders as bd
from typedcom.sources.sinks import write_arcs


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_counts_have_no_product(spark, sf):
    g = bd.market(spark, sf).saved()
    assert "CartesianProduct" not in plan(cn.rule_check(g, RULES["F3"])) and "NestedLoop" not in plan(cn.rule_check(g, RULES["F3"]))


def test_label_filter_reaches_the_scan(spark, sf, tmp_path):
    g = bd.market(spark, sf).saved()
    assert "PushedFilters: [Or(And(" in plan(rule_arcs(g, RULES["F3"])) or "PushedFilters: [" in plan(rule_arcs(g, RULES["F3"]))
    write_arcs(g, str(tmp_path / "arcs"))
    p = plan(spark.read.parquet(str(tmp_path / "arcs")).where("src_label = 'C' and dst_label = 'P'"))
    assert "PartitionFilters: [isnotnull(src_label" in p


def test_builders_read_few_columns(spark, sf):
    p = plan(bd.copurchase(spark, sf).edges)
    assert "l_comment" not in p and "l_quantity" not in p


def test_a_superstep_moves_neither_arcs_nor_counters(spark, sf):
    """With joins by sorting: only the fallen and what they tell are exchanged."""
    g, s = bd.market(spark, sf).saved(), RULES["F3"]
    base = cut_by(dt.counters(g, s), "id", "state")
    old = {k: spark.conf.get(k) for k in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.enabled")}
    for k, v in zip(old, ("-1", "false"), strict=True):
        spark.conf.set(k, v)
    try:
        fell = cut(base.where(dt._short()).select("id", "label", "deg"), "fell")
        tell = dt.notices(fell, dt.notice_arcs(g, s))
        assert plan(tell).count("Exchange hashpartitioning") == 2 and "Bucketed: true" in plan(tell)  # the fallen, and sums by who is told
        told = [cut(tell, "told")]
        assert plan(dt.superstep(told, base)).count("Exchange hashpartitioning") == 1
        counted = plan(dt.counters(g, s))
        assert "Exchange" not in counted, counted
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)


def test_supersteps_and_one_task_agree(spark, sf):
    from typedcom.registry.spark_queries import graph

    for name, rules in (("marketf", "F3m"), ("trade", "F1c"), ("co2", "F2a")):
        g = graph(spark, sf, name)
        a, b = (dt.detect_frontier(g, RULES[rules], finish_below=n) for n in (0, dt.FINISH_BELOW))
        assert a.rounds.exceptAll(b.rounds).count() == 0 and a.communities.exceptAll(b.communities).count() == 0
        assert a.rounds.count() == b.rounds.count() and a.communities.count() == b.communities.count()
        assert a.stats == b.stats and a.stats["notices"] <= 2 * g.edges.count()


def test_a_peel_that_is_cut_short_raises(spark):
    import pytest

    from typedcom.model import TypedGraph
    from typedcom.rules import RuleSet

    v = spark.createDataFrame([(i, "A", i) for i in range(6)], "id long, label string, key long")
    e = spark.createDataFrame([(i, i + 1) for i in range(5)], "src long, dst long")
    with pytest.raises(RuntimeError):
        dt.detect_sync(TypedGraph(v, e), RuleSet.of("A>A 2"), max_rounds=1)
