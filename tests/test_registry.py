"""Registered queries against their SQL, on the smallest tables; all of them run on larger ones outside the tests."""

from pathlib import Path

import duckdb
import pytest

from typedcom.registry import oracle_sql, queries

SOME = ["label_counts_copurchase", "detect_many_copurchase2", "round_index_copurchase2", "label_similarity_pairs", "mine_rules_many", "sliding_window_edges", "windowed_activity_session", "gen_changes_hash", "synthetic_degree_label_hist", "community_report_cube"]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for f in Path(sf).glob("*.parquet"):
        c.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    return c


def rows(names, data):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted((tuple(round(r[i], 5) if isinstance(r[i], float) else r[i] for i in order) for r in data), key=str)


def test_every_query_has_sql():
    """All but those whose answers depend on the order of a local search; these have tests of their own."""
    assert set(queries()) - set(oracle_sql()) == {"f1_summary_search", "probe_and_home_sizes", "similarity_by_search"} and set(oracle_sql()) <= set(queries())


def test_all_sql_runs(con):
    for name, sql in oracle_sql().items():
        if name != "motif_cliques" and "key = 70" not in sql and "key = 210" not in sql and "key = 1905" not in sql:  # those start from a vertex of larger tables; all subsets of a neighbourhood are too many in the smallest, densest ones
            con.sql(sql).fetchall()


@pytest.mark.parametrize("name", SOME)
def test_same_rows(spark, sf, con, name):
    got, want = queries()[name](spark, sf), con.sql(oracle_sql()[name])
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got.columns, got.collect()) == rows(want.columns, want.fetchall())
