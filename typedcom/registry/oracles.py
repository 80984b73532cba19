"""SQL by query name."""

from __future__ import annotations

from ..rules import RuleSet
from ..workloads import A, B, M, gen_rules
from .cases import GRAPH, RULES, START
from .sql import COMMUNITIES, F1, MASK, MINED, TRUTH, code, detected, graph, homogenised, peel, rules, similarity, subsets, with_

KEYED = """pk(g, id, label, i, n) AS (SELECT c.g, v.id, v.label, 0, count(*) OVER (PARTITION BY c.g) FROM v JOIN ck c ON c.label = v.label AND (c.without IS NULL OR c.without <> v.id)
UNION ALL SELECT g, id, label, i, n FROM (SELECT g, id, label, i + 1 AS i, count(*) OVER (PARTITION BY g) AS n, n AS before FROM (
SELECT p.g, p.id, p.label, p.i, p.n FROM pk p LEFT JOIN rk r ON r.g = p.g AND r.sl = p.label
LEFT JOIN (SELECT q.g, a.src, a.dst_label, count(*) AS c FROM arcs a JOIN pk q ON q.id = a.dst GROUP BY 1, 2, 3) t ON t.g = p.g AND t.src = p.id AND t.dst_label = r.dl
GROUP BY 1, 2, 3, 4, 5 HAVING bool_and(r.k IS NULL OR coalesce(t.c, 0) >= r.k))) WHERE n < before),
lk AS MATERIALIZED (SELECT g, id, label FROM (SELECT *, max(i) OVER (PARTITION BY g) AS m FROM pk) WHERE i = m),
corek AS MATERIALIZED (SELECT p.g, p.id, p.label FROM lk p LEFT JOIN rk r ON r.g = p.g AND r.sl = p.label
LEFT JOIN (SELECT q.g, a.src, a.dst_label, count(*) AS c FROM arcs a JOIN lk q ON q.id = a.dst GROUP BY 1, 2, 3) t ON t.g = p.g AND t.src = p.id AND t.dst_label = r.dl
GROUP BY 1, 2, 3 HAVING bool_and(r.k IS NULL OR coalesce(t.c, 0) >= r.k))"""
KEYED_COMMUNITIES = """cak AS MATERIALIZED (SELECT x.g, a.src, a.dst FROM arcs a JOIN corek x ON x.id = a.src JOIN corek y ON y.id = a.dst AND y.g = x.g),
compk(g, id, low, i, tot) AS (SELECT g, id, id, 0, sum(id::HUGEINT) OVER (PARTITION BY g) FROM corek
UNION ALL SELECT g, id, low, i, tot FROM (SELECT g, id, low, i + 1 AS i, sum(low::HUGEINT) OVER (PARTITION BY g) AS tot, tot AS before FROM (
SELECT p.g, p.id, p.i, p.tot, least(p.low, coalesce(min(q.low), p.low)) AS low FROM compk p LEFT JOIN cak ON cak.g = p.g AND cak.src = p.id LEFT JOIN compk q ON q.g = p.g AND q.id = cak.dst GROUP BY p.g, p.id, p.i, p.tot, p.low)) WHERE tot < before),
commk AS MATERIALIZED (SELECT g, low AS community_id, id FROM (SELECT *, max(i) OVER (PARTITION BY g) AS m FROM compk) WHERE i = m)"""


def keyed_rules(s: RuleSet, keys: str) -> str:
    """The same rules for every key of a SELECT of g, without (a vertex left out, or null)."""
    return f"{rules(s)}, keys AS MATERIALIZED ({keys}), rk AS MATERIALIZED (SELECT g, sl, dl, k FROM keys, rules), ck AS MATERIALIZED (SELECT g, label, without FROM keys, conc)"


def degrees(ks: str) -> str:
    """Minimum degree g for each g of a SELECT."""
    return f"keys AS MATERIALIZED ({ks}), rk AS MATERIALIZED (SELECT g, '*' AS sl, '*' AS dl, g AS k FROM keys), ck AS MATERIALIZED (SELECT g, '*' AS label, NULL::BIGINT AS without FROM keys)"


def changes(share: float, seed: int, tag: str = "") -> str:
    """CTEs cnt, dels, ranked, tot, cand, near, adds and ch of one batch, their names ending in tag."""
    return f"""cnt{tag} AS MATERIALIZED (SELECT floor(count(*) * {share} / 2)::BIGINT AS n FROM e),
dels{tag} AS MATERIALIZED (SELECT src, dst FROM (SELECT *, row_number() OVER (ORDER BY ((src & {MASK}) * {A} + (dst & {MASK}) * {B} + {seed}) % {M}, src, dst) AS nth FROM e) WHERE nth <= (SELECT n FROM cnt{tag})),
ranked{tag} AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY id) - 1 AS rank FROM v WHERE id IN (SELECT src FROM e UNION SELECT dst FROM e)),
tot{tag} AS MATERIALIZED (SELECT count(*) AS c FROM ranked{tag}),
cand{tag} AS MATERIALIZED (SELECT i, (i * {A} + {seed}) % c AS x, (i * {B} + (i // c) * {A} + {seed * 7 + 1}) % c AS y FROM tot{tag}, (SELECT range AS i FROM range((SELECT 4 * n + 16 FROM cnt{tag})))),
near{tag} AS MATERIALIZED (SELECT least(a.id, b.id) AS src, greatest(a.id, b.id) AS dst, min(i) AS i FROM cand{tag} JOIN ranked{tag} a ON a.rank = x JOIN ranked{tag} b ON b.rank = y WHERE x <> y GROUP BY 1, 2),
adds{tag} AS MATERIALIZED (SELECT src, dst FROM (SELECT *, row_number() OVER (ORDER BY i) AS nth FROM near{tag} WHERE (src, dst) NOT IN (SELECT (src, dst) FROM e)) WHERE nth <= (SELECT n FROM cnt{tag})),
ch{tag} AS MATERIALIZED (SELECT 'add' AS op, src, dst FROM adds{tag} UNION ALL SELECT 'del', src, dst FROM dels{tag})"""


NEW_GRAPH = "v AS MATERIALIZED (SELECT * FROM v1), e AS MATERIALIZED ({0}), arcs AS MATERIALIZED (SELECT x.src, x.dst, a.label AS src_label, b.label AS dst_label FROM (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e) x JOIN v a ON a.id = x.src JOIN v b ON b.id = x.dst)"


def after(case: str, batches: list[tuple[float, int]], edges: str = "") -> str:
    """Parts of a query on the graph of a case after batches (share, seed), all drawn from the first graph; that keeps its CTEs in a nested query."""
    tags = "abcdef"[: len(batches)]
    old = with_(graph(GRAPH[case]), *[changes(share, seed, f"_{t}") for t, (share, seed) in zip(tags, batches, strict=True)])
    now = "SELECT src, dst FROM e"
    for t in tags:
        now = f"SELECT src, dst FROM (SELECT src, dst FROM ({now}) UNION SELECT src, dst FROM adds_{t}) WHERE (src, dst) NOT IN (SELECT (src, dst) FROM dels_{t})"
    return with_(f"v1 AS MATERIALIZED ({old} SELECT id, label, key FROM v)", NEW_GRAPH.format(f"{old} {edges or now}"), peel(RULES[case]), COMMUNITIES)


def mined_sets(n: int) -> list[str]:
    """CTEs of the n first mined rule sets with no, one and two adjustments (keys g = group * 10 + step), the communities of each, and picked(g, step): the first step that finds three, or the last."""
    relaxed = """m{1} AS MATERIALIZED (SELECT group_id, sl, dl, k - CASE WHEN nth = 1 THEN 1 ELSE 0 END AS k FROM (SELECT *, row_number() OVER (PARTITION BY group_id ORDER BY k DESC, sl, dl) AS nth FROM m{0}) WHERE k > 1 OR nth > 1)"""
    steps = " UNION ALL ".join(f"SELECT group_id * 10 + {i} AS g, sl, dl, k FROM m{i}" for i in range(3))
    return [
        graph("cof"), TRUTH, MINED,
        f"first AS MATERIALIZED (SELECT DISTINCT group_id FROM truth ORDER BY 1 LIMIT {n})",
        "m0 AS MATERIALIZED (SELECT group_id, src_label AS sl, dst_label AS dl, k FROM mined WHERE group_id IN (SELECT group_id FROM first))",
        relaxed.format(0, 1), relaxed.format(1, 2),
        f"rk AS MATERIALIZED ({steps})",
        "ck AS MATERIALIZED (SELECT DISTINCT group_id * 10 + s AS g, label, NULL::BIGINT AS without FROM m, range(3) r(s) WHERE group_id IN (SELECT group_id FROM first))",
        KEYED, KEYED_COMMUNITIES,
        "nc AS MATERIALIZED (SELECT g.group_id, s AS step, coalesce(n, 0) AS n FROM first g CROSS JOIN range(3) r(s) LEFT JOIN (SELECT g, count(DISTINCT community_id) AS n FROM commk GROUP BY 1) c ON c.g = g.group_id * 10 + s)",
        "picked AS MATERIALIZED (SELECT group_id, coalesce(min(step) FILTER (n >= 3), 2) AS step FROM nc GROUP BY 1)",
    ]


def truth_found(n: int) -> str:
    """Their communities, as found(found_id, id) with query."""
    return with_(*mined_sets(n), "found AS MATERIALIZED (SELECT group_id || ':' || community_id AS found_id, group_id AS query, id FROM commk JOIN picked p ON commk.g = p.group_id * 10 + p.step)", F1)


SUMMARY = """SELECT min(gs)::BIGINT AS min_groups, max(gs)::BIGINT AS max_groups, round(avg(gs), 6) AS mean_groups, round(min(f), 6) AS min_f1, round(max(f), 6) AS max_f1, round(avg(f), 6) AS mean_f1, (SELECT count(DISTINCT group_id) FROM best) AS overall
FROM (SELECT query, count(DISTINCT group_id) AS gs, avg(f1) AS f FROM best JOIN (SELECT DISTINCT found_id, query FROM found) USING (found_id) GROUP BY 1)"""
COMM = "SELECT community_id, label, key FROM communities"
ROUNDS = "SELECT label, key, r FROM rounds"


def detected_on(name: str, s: RuleSet) -> str:
    return with_(graph(name), peel(s), COMMUNITIES)


def _searched(case: str, rest: str) -> str:
    return with_(graph(GRAPH[case]), peel(RULES[case]), COMMUNITIES, subsets(case)) + rest


def _windows(kind: str) -> str:
    us = "epoch_us(ts)"
    if kind == "session":
        gap = 1_800_000_000
        return f"""WITH t AS (SELECT event_type, {us} AS t, lag({us}) OVER (PARTITION BY event_type ORDER BY ts) AS p FROM events),
s AS (SELECT event_type, t, sum(CASE WHEN p IS NULL OR t - p > {gap} THEN 1 ELSE 0 END) OVER (PARTITION BY event_type ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM t)
SELECT min(t) AS start_us, max(t) + {gap} AS end_us, event_type, count(*) AS n FROM s GROUP BY event_type, k"""
    hour, half = 3_600_000_000, 1_800_000_000
    starts = f"(SELECT {us} // {hour} * {hour} AS s, event_type FROM events)" if kind == "tumbling" else f"(SELECT {us} // {half} * {half} - o * {half} AS s, event_type FROM events, range(2) r(o))"
    return f"SELECT s AS start_us, s + {hour} AS end_us, event_type, count(*) AS n FROM {starts} GROUP BY 1, 2, 3"


def _report(grouping: str) -> str:
    return detected("F2a") + f"SELECT community_id, label, count(*) AS n FROM communities GROUP BY {grouping}"


def oracles() -> dict[str, str]:
    out: dict[str, str] = {}
    for q, name in (("trade", "trade"), ("market", "marketf"), ("copurchase", "co2")):
        out[f"label_counts_{q}"] = with_(graph(name)) + "SELECT v.label, v.key, a.dst_label, count(*) AS n FROM arcs a JOIN v ON v.id = a.src GROUP BY 1, 2, 3"
    for q, case in {"detect_sync_copurchase2": "F2b", "detect_rescan_copurchase2": "F2b", "detect_counters_copurchase2": "F2b", "detect_cascade_copurchase2": "F2b", "detect_many_copurchase2": "F2a", "detect_trade": "F1c", "detect_trade_types": "F1b", "detect_market_f": "F3", "detect_market_types": "F3m", "detect_activity": "F4", "detect_orders_parts": "W11", "detect_suppliers_nations": "W12"}.items():
        out[q] = detected(case) + COMM
    for q, case in {"copurchase2": "F2b", "market_f": "F3", "activity": "F4", "long_cascade": "F1a"}.items():
        out[f"round_index_{q}"] = with_(graph(GRAPH[case]), peel(RULES[case])) + ROUNDS
    f3 = with_(graph("marketf"), rules(RULES["F3"]), "n AS MATERIALIZED (SELECT src, dst_label, count(*) AS n FROM arcs GROUP BY 1, 2)", "chk AS MATERIALIZED (SELECT v.id, v.label, v.key, r.dl AS dst_label, r.k::BIGINT AS need, coalesce(n.n, 0) AS have, coalesce(n.n, 0) >= r.k AS ok FROM v JOIN rules r ON r.sl = v.label LEFT JOIN n ON n.src = v.id AND n.dst_label = r.dl)")
    out["rule_check_market"] = f3 + "SELECT label, key, dst_label, need, have, ok FROM chk"
    out["qualified_round1_market"] = f3 + "SELECT v.label, v.key, v.label IN (SELECT label FROM conc) AND coalesce(o.ok, true) AS ok FROM v LEFT JOIN (SELECT id, bool_and(ok) AS ok FROM chk GROUP BY 1) o USING (id)"
    out["is_community_checks"] = detected("F2b") + "SELECT c.community_id, count(DISTINCT c.id) AS size, min(coalesce(n, 0) - k) AS spare, 0::BIGINT AS elsewhere FROM communities c JOIN rules r ON r.sl = c.label LEFT JOIN (SELECT a.src, a.dst_label, count(*) AS n FROM arcs a JOIN communities x ON x.id = a.src JOIN communities y ON y.id = a.dst AND y.community_id = x.community_id GROUP BY 1, 2) h ON h.src = c.id AND h.dst_label = r.dl GROUP BY 1"
    out["rule_cardinality"] = with_(rules(RULES["F1b"])) + "SELECT sl AS label, sum(k)::BIGINT AS card FROM rules GROUP BY 1"
    out["edge_label_rules_lineitem"] = with_(graph("trade"), "op AS MATERIALIZED (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem WHERE l_returnflag = 'R')") + "SELECT label, key, coalesce(n, 0) >= 2 AS ok FROM v LEFT JOIN (SELECT 'O' AS label, o AS key, count(*) AS n FROM op GROUP BY 2 UNION ALL SELECT 'P', p, count(*) FROM op GROUP BY 2) USING (label, key) WHERE label IN ('O', 'P')"
    out["detect_empty_market_f"] = with_(graph("marketf"), peel(RULES["F3e"])) + "SELECT 'total' AS label, count(*) AS n FROM core"
    out["detect_min_size"] = detected("F3s") + "SELECT m::BIGINT AS min_size, (SELECT count(*) FROM (SELECT community_id FROM communities GROUP BY 1 HAVING count(*) >= m)) AS communities FROM (VALUES (1), (2)) t(m)"
    out["detect_after_changes"] = after("F4", [(0.02, 7)]) + "SELECT label, key FROM core"
    out["detect_after_three_batches"] = after("F4", [(0.04, 7 + k) for k in range(3)]) + "SELECT r.label, r.key, r, community_id FROM rounds r LEFT JOIN communities c USING (id)"
    for q, edges in (("inserts", "SELECT src, dst FROM e UNION SELECT src, dst FROM adds_a"), ("deletions", "SELECT src, dst FROM e WHERE (src, dst) NOT IN (SELECT (src, dst) FROM dels_a)")):
        old = with_(graph("cof"), peel(RULES["F5"])) + "SELECT id, label, key, r FROM rounds"
        out[f"round_index_after_{q}"] = after("F5", [(0.02, 3)], edges) + f"SELECT o.label, o.key, o.r AS r_before, n.r AS r_after FROM ({old}) o JOIN rounds n USING (id)"
    out["components_copurchase"] = with_(graph("co3"), "core AS MATERIALIZED (SELECT id, label, key FROM v WHERE id IN (SELECT src FROM arcs))", COMMUNITIES) + "SELECT community_id AS component_id, key FROM communities"
    out["home_of_vertex"] = detected("F6") + f"SELECT {START['F6']}::BIGINT AS q, key FROM communities WHERE community_id = (SELECT community_id FROM communities WHERE key = {START['F6']})"
    # an index holds where each round is 1 + the least k-th largest of the neighbours' rounds
    out["round_index_violations"] = with_(graph("marketf"), peel(RULES["F3"]), f"rn AS MATERIALIZED (SELECT a.src, a.dst_label, coalesce(r.r, {1 << 60}) AS r, row_number() OVER (PARTITION BY a.src, a.dst_label ORDER BY coalesce(r.r, {1 << 60}) DESC) AS nth FROM ra a JOIN rounds r ON r.id = a.dst)", "low AS (SELECT x.id, x.r, min(coalesce(rn.r, 0)) AS low FROM rounds x JOIN rules u ON u.sl = x.label LEFT JOIN rn ON rn.src = x.id AND rn.dst_label = u.dl AND rn.nth = u.k GROUP BY 1, 2)") + "SELECT count(*) AS violations FROM low WHERE r IS DISTINCT FROM CASE WHEN low + 1 <= (SELECT count(*) FROM rounds) THEN low + 1 END"
    out["peel_op_counts"] = with_(graph("co2"), peel(RULES["F2b"]), "top AS (SELECT max(r) AS m FROM rounds)", f"nt AS (SELECT count(*) AS n FROM ra a JOIN rounds s ON s.id = a.src JOIN rounds d ON d.id = a.dst WHERE coalesce(d.r, {1 << 60}) < coalesce(s.r, {1 << 60}))") + "SELECT 'sync' AS method, m::BIGINT AS rounds, (SELECT sum(least(coalesce(r, m + 1), m + 1)) FROM rounds)::BIGINT AS tests, 0::BIGINT AS notices FROM top UNION ALL SELECT 'frontier', m::BIGINT, (SELECT count(*) FROM rounds) + n, n FROM top, nt"
    # searches
    for case in ("F5", "F6", "F7"):  # what is found is no larger than the smallest of all subsets
        out[f"exact_search_{case.lower()}"] = _searched(case, "SELECT q, size, 'found' AS status, true AS optimal FROM best")
        for m in ("greedy_search", "local_search", "indexed_search", "local_supersteps"):
            out[f"{m}_{case.lower()}"] = _searched(case, "SELECT q, size FROM best")
    out["all_search_f6"], out["bruteforce_search_f5"] = out["greedy_search_f6"], out["exact_search_f5"]
    out["greedy_large_f6"] = _searched("F6", "SELECT q, size FROM best WHERE q IN (210, 690)")
    out["local_equals_indexed"] = _searched("F6", "SELECT q, size AS size_local, size AS size_indexed, 0::INT AS other_members, 0::INT AS other_probes FROM best")
    out["candidate_prune_ablation"] = _searched("F6", "SELECT q, size AS size_pruned, size AS size_unpruned, 0::INT AS more_probes FROM best")
    out["local_empty"] = with_(graph("cof"), peel(RULES["F7"])) + "SELECT key AS q, 'empty' AS status FROM rounds WHERE r IS NOT NULL ORDER BY key, label LIMIT 5"
    drags = with_(graph("cof"), peel(RULES["F5"]), COMMUNITIES, "home AS MATERIALIZED (SELECT id, label, key FROM communities WHERE community_id = (SELECT community_id FROM communities WHERE key = 70))")
    inner = with_(f"v AS MATERIALIZED ({drags} SELECT id, label, key FROM home), arcs AS MATERIALIZED ({drags} SELECT a.* FROM arcs a JOIN home x ON x.id = a.src JOIN home y ON y.id = a.dst)", keyed_rules(RULES["F5"], "SELECT id AS g, id AS without FROM v"), KEYED, KEYED_COMMUNITIES)
    q70 = f"({code('P')} + 70)"
    out["drag_sets_f5"] = inner + f"SELECT w.key AS v, m.key AS member FROM v w, v m WHERE NOT EXISTS (SELECT 1 FROM commk c JOIN commk o ON o.g = c.g AND o.community_id = c.community_id WHERE c.g = w.id AND c.id = {q70} AND o.id = m.id AND w.id <> {q70})"
    out["minimality_f5"] = inner + "SELECT m.key AS q, bool_and(NOT EXISTS (SELECT 1 FROM commk c WHERE c.g = w.id AND c.id = m.id AND w.id <> m.id)) AS minimal FROM v w, v m GROUP BY 1"
    small = with_(graph("co2"), peel(RULES["F2b"]), "t AS MATERIALIZED (SELECT e.src, e.dst FROM e JOIN core a ON a.id = src JOIN core b ON b.id = dst)")
    three = "t a JOIN t b ON b.src = a.dst JOIN t c ON c.src = a.src AND c.dst = b.dst"
    out["min_core_subgraph"] = small + f"SELECT CASE WHEN EXISTS (SELECT 1 FROM {three}) THEN 3 END::BIGINT AS size"
    out["clique_via_search"] = small + f"SELECT 2::BIGINT AS k, count(*) > 0 AS has FROM t UNION ALL SELECT 3, count(*) > 0 FROM {three} UNION ALL SELECT 4, count(*) > 0 FROM {three} JOIN t d ON d.src = c.dst JOIN t f ON f.src = a.src AND f.dst = d.dst JOIN t h ON h.src = b.src AND h.dst = d.dst"
    # changes
    ch = with_(graph("cof"), changes(0.1, 3))
    out["gen_changes_hash"] = ch + f"SELECT op, src & {MASK} AS src, dst & {MASK} AS dst FROM ch"
    f5 = with_(graph("cof"), changes(0.1, 3, "_a"), "ch AS (SELECT * FROM ch_a)", peel(RULES["F5"]), COMMUNITIES, "home AS MATERIALIZED (SELECT id, key FROM communities WHERE community_id = (SELECT community_id FROM communities WHERE key = 70))")
    out["relevant_changes"] = f5 + f"SELECT op, src & {MASK} AS src, dst & {MASK} AS dst FROM ch WHERE src IN (SELECT id FROM home) AND dst IN (SELECT id FROM home)"
    members = detected("F5") + f"SELECT key FROM communities WHERE community_id = (SELECT community_id FROM communities WHERE key = {START['F5']})"
    out["dynamic_search_batch"] = after("F5", [(0.1, 3)]).rstrip() + f",\n{subsets('F5')}\nSELECT o.key AS q, CASE WHEN o.key IN (SELECT key FROM core) THEN 'found' ELSE 'empty' END AS status, coalesce(size, 0)::INT AS size FROM ({members}) o LEFT JOIN best ON best.q = o.key"
    out["dynamic_search_supersteps"] = out["dynamic_search_fresh"] = out["dynamic_search_batch"]
    chain = [f"SELECT {k}::BIGINT AS batch, q, status FROM ({after('F7', [(0.06, 5 + i) for i in range(k + 1)])} SELECT key AS q, CASE WHEN id IN (SELECT id FROM core) THEN 'found' ELSE 'empty' END AS status FROM v WHERE label IN (SELECT label FROM conc) AND key % 4 = 1)" for k in range(3)]
    out["dynamic_search_chain"] = out["stream_search_batches"] = " UNION ALL ".join(chain)
    week = 7 * 86_400_000_000
    out["sliding_window_edges"] = f"""WITH r AS (SELECT DISTINCT user_id AS u, (props::JSON ->> '$.k')::BIGINT AS k, epoch_us(ts) AS t FROM events WHERE event_type = 'purchase' AND (props::JSON ->> '$.k') IS NOT NULL),
w AS (SELECT *, lag(t) OVER (PARTITION BY u, k ORDER BY t) AS p, lead(t) OVER (PARTITION BY u, k ORDER BY t) AS x FROM r)
SELECT 'add' AS op, u AS a, k AS b, t AS us FROM w WHERE p IS NULL OR t - p >= {week} UNION ALL SELECT 'del', u, k, t + {week} FROM w WHERE x IS NULL OR x - t >= {week}"""
    hour = 3_600_000_000
    out["stream_equals_batch"] = f"SELECT event_type, count(*)::BIGINT AS n FROM events WHERE epoch_us(ts) // {hour} * {hour} + {hour} <= (SELECT epoch_us(max(ts)) // 1000 * 1000 - {hour} FROM events) GROUP BY 1"
    for k in ("tumbling", "sliding", "session"):
        out[f"windowed_activity_{k}"] = _windows(k)
    out["late_rows"] = f"WITH t AS (SELECT event_id, epoch_us(ts) - CASE WHEN (event_id * {A} + {B}) % {M} % 100 = 0 THEN 6 * {hour} ELSE 0 END AS t FROM events), m AS (SELECT *, max(t) OVER (ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS top FROM t) SELECT event_id FROM m WHERE top - t > {hour}"
    # mining
    mined = with_(graph("cof"), TRUTH, MINED)
    out["mine_rules_many"] = mined + "SELECT group_id, src_label, dst_label, k FROM mined"
    out["mine_rules_order"] = mined + "SELECT src_label, dst_label, k FROM mined WHERE group_id = (SELECT min(group_id) FROM truth)"
    s, steps = RULES["F5"], []
    for step in range(3):
        steps.append(f"SELECT {step}::BIGINT AS step, {sum(k for _, _, k in s.rows())}::BIGINT AS sum_k, ({with_(graph('cof'), peel(s), COMMUNITIES)} SELECT count(DISTINCT community_id) FROM communities) AS n_communities")
        s = s.relaxed()
    out["relax_rules"] = " UNION ALL ".join(steps)
    # baselines
    for q, name, k in (("kcore_market", "marketf", 14), ("kcore_copurchase2", "co2", 3)):
        out[q] = with_(homogenised(name), peel(RuleSet.core(k))) + "SELECT v0.label, v0.key FROM core JOIN v0 USING (id)"
    out["kcore_all_d"] = with_(homogenised("co2"), degrees("SELECT range::INT AS g FROM range(1, 12)"), KEYED) + "SELECT v.key, coalesce(max(c.g), 0)::BIGINT AS d FROM v LEFT JOIN corek c USING (id) GROUP BY 1"
    out["mindegree_search"] = f"SELECT q, CASE WHEN q IN ({with_(homogenised('co2'), peel(RuleSet.core(2)))} SELECT key FROM core) THEN 'found' ELSE 'empty' END AS status FROM ({detected('F6')} SELECT key AS q FROM communities WHERE community_id = (SELECT community_id FROM communities WHERE key = 210))"
    out["ktruss_copurchase2"] = with_(graph("co2"), """tri AS MATERIALIZED (SELECT a.src AS a, a.dst AS b, b.dst AS c FROM e a JOIN e b ON b.src = a.dst JOIN e c ON c.src = a.src AND c.dst = b.dst),
tk(k, a, b, c, i, n) AS (SELECT k, a, b, c, 0, count(*) OVER (PARTITION BY k) FROM tri, range(3, 12) r(k)
UNION ALL SELECT k, a, b, c, i, n FROM (SELECT k, a, b, c, i + 1 AS i, count(*) OVER (PARTITION BY k) AS n, n AS before FROM (
SELECT t.k, t.a, t.b, t.c, t.i, t.n, least(p.s, q.s, r.s) AS low FROM tk t JOIN (SELECT k, u, v, count(*) AS s FROM (SELECT k, a AS u, b AS v FROM tk UNION ALL SELECT k, a, c FROM tk UNION ALL SELECT k, b, c FROM tk) GROUP BY 1, 2, 3) p ON p.k = t.k AND p.u = t.a AND p.v = t.b
JOIN (SELECT k, u, v, count(*) AS s FROM (SELECT k, a AS u, b AS v FROM tk UNION ALL SELECT k, a, c FROM tk UNION ALL SELECT k, b, c FROM tk) GROUP BY 1, 2, 3) q ON q.k = t.k AND q.u = t.a AND q.v = t.c
JOIN (SELECT k, u, v, count(*) AS s FROM (SELECT k, a AS u, b AS v FROM tk UNION ALL SELECT k, a, c FROM tk UNION ALL SELECT k, b, c FROM tk) GROUP BY 1, 2, 3) r ON r.k = t.k AND r.u = t.b AND r.v = t.c) WHERE low >= k - 2) WHERE n < before),
tl AS MATERIALIZED (SELECT k, a, b, c FROM (SELECT *, max(i) OVER (PARTITION BY k) AS m FROM tk) WHERE i = m),
sides AS MATERIALIZED (SELECT k, u, v, count(*) AS s FROM (SELECT k, a AS u, b AS v FROM tl UNION ALL SELECT k, a, c FROM tl UNION ALL SELECT k, b, c FROM tl) GROUP BY 1, 2, 3),
whole AS MATERIALIZED (SELECT t.k, t.a, t.b, t.c FROM tl t JOIN sides p ON p.k = t.k AND p.u = t.a AND p.v = t.b AND p.s >= t.k - 2 JOIN sides q ON q.k = t.k AND q.u = t.a AND q.v = t.c AND q.s >= t.k - 2 JOIN sides r ON r.k = t.k AND r.u = t.b AND r.v = t.c AND r.s >= t.k - 2),
held AS (SELECT k, a AS u, b AS v FROM whole UNION SELECT k, a, c FROM whole UNION SELECT k, b, c FROM whole)""") + f"SELECT e.src & {MASK} AS u, e.dst & {MASK} AS v, coalesce(max(s.k), 2)::BIGINT AS trussness FROM e LEFT JOIN held s ON s.u = e.src AND s.v = e.dst GROUP BY 1, 2"
    out["motif_triangles"] = with_(graph("co2")) + "SELECT array_to_string(list_sort([x.label, y.label, z.label]), '|') AS labels, count(*) AS n FROM e a JOIN e b ON b.src = a.dst JOIN e c ON c.src = a.src AND c.dst = b.dst JOIN v x ON x.id = a.src JOIN v y ON y.id = a.dst JOIN v z ON z.id = b.dst GROUP BY 1"
    # all subsets of the neighbourhood of each query, without two of different labels that are not adjacent
    out["motif_cliques"] = detected("F2b").rstrip() + f""",
near AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY q ORDER BY id <> q, id) - 1 AS b FROM (SELECT c.id AS q, c.id, c.label FROM communities c UNION SELECT c.id, a.dst, a.dst_label FROM communities c JOIN arcs a ON a.src = c.id WHERE a.dst_label IN (SELECT label FROM conc))),
clash AS MATERIALIZED (SELECT x.q, (1::BIGINT << x.b::INT) | (1::BIGINT << y.b::INT) AS two FROM near x JOIN near y ON x.q = y.q AND x.b < y.b AND x.label <> y.label WHERE NOT EXISTS (SELECT 1 FROM arcs a WHERE a.src = x.id AND a.dst = y.id)),
sets AS MATERIALIZED (SELECT q, unnest(range(1, 1::BIGINT << count(*)::INT, 2)) AS s FROM near GROUP BY q)
SELECT q & {MASK} AS q, max(bit_count(s))::BIGINT AS size FROM sets WHERE NOT EXISTS (SELECT 1 FROM clash c WHERE c.q = sets.q AND sets.s & c.two = c.two) GROUP BY 1"""
    # measures
    out["label_similarity_pairs"] = with_(graph("co2"), similarity("SELECT src AS u, dst AS v FROM e JOIN v a ON a.id = src JOIN v b ON b.id = dst WHERE a.label = b.label")) + f"SELECT pr.u & {MASK} AS u, pr.v & {MASK} AS v, round(coalesce(sim, 0), 6) AS sim FROM pr LEFT JOIN sims USING (u, v)"
    inside = similarity("SELECT a.id AS u, b.id AS v FROM communities a JOIN communities b ON a.community_id = b.community_id AND a.label = b.label AND a.id < b.id")
    total = "SELECT c.community_id, c.label, round(avg(coalesce(sim, 0)), 6) AS avg_sim, count(*) AS pairs FROM pr LEFT JOIN sims USING (u, v) JOIN communities c ON c.id = pr.u GROUP BY 1, 2"
    out["community_similarity_rule"] = detected("F2a").rstrip() + ",\n" + inside + "\n" + total
    five = with_(homogenised("co2"), peel(RuleSet.core(3)), COMMUNITIES) + "SELECT community_id, c.id, v0.label, c.key FROM communities c JOIN v0 USING (id)"
    out["community_similarity_mindegree"] = with_(graph("co2"), f"communities AS MATERIALIZED ({five})", inside) + total
    out["sql_table_function"] = detected("F2b") + COMM
    out["counter_table"] = with_(graph("marketf"), rules(RULES["F3"])) + "SELECT count(*) AS rows, (4 * sum((SELECT count(*) FROM rules r WHERE r.sl = v.label)))::BIGINT AS counter_bytes FROM v WHERE label IN (SELECT label FROM conc)"
    prof = "prof AS MATERIALIZED (SELECT id, list(n ORDER BY dst_label) AS p FROM (SELECT a.id, l.dst_label, coalesce(n.n, 0) AS n FROM v a CROSS JOIN (SELECT DISTINCT dst_label FROM n) l LEFT JOIN n ON n.id = a.id AND n.dst_label = l.dst_label) GROUP BY 1)"
    networks = []
    for name, labels in (("marketf", ("C", "P", "S")), ("cof", ("ECONOMY", "LARGE", "MEDIUM", "SMALL"))):
        parts = []
        for k in range(2, 10):
            rule = detected_on(name, gen_rules(labels, k, 3, equal=True)) + "SELECT community_id, id, label FROM communities"
            degree = with_(homogenised(name, ", ".join(f"'{x}'" for x in labels)), peel(RuleSet.core(k)), COMMUNITIES) + "SELECT community_id, c.id, v0.label FROM communities c JOIN v0 USING (id)"
            parts += [f"SELECT '{how}' AS how, {k}::BIGINT AS k, * FROM ({q})" for how, q in (("rule", rule), ("degree", degree))]
        one = with_(graph(name), "members AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")", "n AS MATERIALIZED (SELECT src AS id, dst_label, count(*) AS n FROM arcs GROUP BY 1, 2)", prof, "g AS MATERIALIZED (SELECT how, k, community_id, label, p, count(*) AS c FROM members JOIN prof USING (id) GROUP BY 1, 2, 3, 4, 5)", "pr AS (SELECT a.how, a.k, a.label, CASE WHEN a.p = b.p THEN a.c * (a.c - 1) / 2 ELSE a.c * b.c END AS m, list_sum(list_transform(list_zip(a.p, b.p), lambda z: least(z[1], z[2]))) / nullif(list_sum(list_transform(list_zip(a.p, b.p), lambda z: greatest(z[1], z[2]))), 0)::DOUBLE AS s FROM g a JOIN g b ON a.how = b.how AND a.k = b.k AND a.community_id = b.community_id AND a.label = b.label AND a.p <= b.p)") + f"SELECT '{name}' AS network, how, k, label, round(sum(m * coalesce(s, 0)) / sum(m), 6) AS sim, sum(m)::BIGINT AS pairs FROM pr WHERE m > 0 GROUP BY 2, 3, 4"
        networks.append(f"SELECT * FROM ({one})")
    out["similarity_by_cardinality"] = " UNION ALL ".join(networks)
    ratio = "SELECT '{0}' AS \"case\", method, q, 1.0::DOUBLE AS ratio FROM ({1}), (VALUES ('exact'), ('greedy'), ('local'), ('indexed')) t(method)"
    out["size_ratio"] = " UNION ALL ".join(ratio.format(c, _searched(c, "SELECT q FROM best")) for c in ("F5", "F6", "F7"))
    found = truth_found(10)
    out["adjusted_rules"] = with_(*mined_sets(10)) + "SELECT p.group_id, p.step::BIGINT AS steps, (SELECT sum(k) FROM rk WHERE g = p.group_id * 10 + p.step)::BIGINT AS sum_k, n AS n_communities FROM picked p JOIN nc USING (group_id, step)"
    out["f1_best_mapping"] = found + "SELECT found_id, group_id, round(f1, 6) AS f1 FROM best"
    out["f1_one_to_one"] = found.rstrip() + """,
falling AS MATERIALIZED (SELECT row_number() OVER (ORDER BY f1 DESC, found_id, group_id) AS n, found_id, group_id, f1 FROM f1),
taken(n, fs, gs, found_id, group_id, f1) AS (SELECT 0::BIGINT, []::VARCHAR[], []::BIGINT[], NULL::VARCHAR, NULL::BIGINT, NULL::DOUBLE
UNION ALL SELECT o.n, list_append(t.fs, o.found_id), list_append(t.gs, o.group_id), o.found_id, o.group_id, o.f1 FROM taken t JOIN falling o ON o.n = (SELECT min(p.n) FROM falling p WHERE p.n > t.n AND NOT list_contains(t.fs, p.found_id) AND NOT list_contains(t.gs, p.group_id)))
SELECT found_id, group_id, round(f1, 6) AS f1 FROM taken WHERE n > 0"""
    out["f1_summary_detect"] = found + SUMMARY
    out["f1_mindegree"] = with_(homogenised("cof"), TRUTH, degrees("SELECT range::INT AS g FROM range(1, 40)"), KEYED, KEYED_COMMUNITIES, "found AS MATERIALIZED (SELECT g || ':' || community_id AS found_id, g AS query, id FROM commk)", F1) + SUMMARY
    # workloads
    out["gen_rules_cardinality"] = "SELECT k::BIGINT AS wanted, k::DOUBLE AS mean_card, 4::BIGINT AS labels FROM range(2, 10) r(k)"
    out["pick_query"] = with_(graph("co2"), peel(RULES["F6"])) + f"SELECT key AS q FROM core ORDER BY (key * {A} + 5) % {M}, key LIMIT 3"
    spot = "((((({0}) * 1103515245 + {1}) % 2147483647) // 2) % 1048576)"
    at = lambda i, salt: spot.format(i, 12_345 + salt * 7_919 + 104_729)
    skew = lambda i, salt, m: f"floor({at(i, salt)} * {at(i, salt)} / 1099511627776.0::DOUBLE * {m})::BIGINT"
    out["synthetic_degree_label_hist"] = f"WITH v AS (SELECT range AS id, 'L' || {skew('range', 3, 8)} AS label FROM range(2000)), p AS (SELECT {skew('range', 1, 2000)} AS a, ({at('range', 2)} * 37 + range) % 2000 AS b FROM range(10000)), e AS (SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM p WHERE a <> b), d AS (SELECT id, count(*) AS degree FROM (SELECT src AS id FROM e UNION ALL SELECT dst FROM e) GROUP BY 1) SELECT label, coalesce(degree, 0) AS degree, count(*) AS n FROM v LEFT JOIN d USING (id) GROUP BY 1, 2"
    out["vectors_knn_graph"] = "WITH t AS (SELECT vec_id::BIGINT AS vec_id, embedding::DOUBLE[] AS e, sqrt(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[])) AS m FROM embeddings), c AS (SELECT a.vec_id AS u, b.vec_id AS v, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(-list_inner_product(a.e, b.e) / (a.m * b.m), 9), b.vec_id) AS rank FROM t a JOIN t b ON a.vec_id <> b.vec_id) SELECT u, v, rank FROM c WHERE rank <= 3"
    out["corpus_graph_degrees"] = with_(graph("corpus")) + "SELECT src_label AS label, dst_label, sum(n)::BIGINT AS n, count(*) AS vertices FROM (SELECT src, src_label, dst_label, count(*) AS n FROM arcs GROUP BY 1, 2, 3) GROUP BY 1, 2"
    out["union_graph_label_stats"] = " UNION ALL ".join(f"SELECT '{n}' AS graph, vertices, edges, labels FROM ({with_(graph(n))} SELECT count(*) AS vertices, (SELECT count(*) FROM e) AS edges, count(DISTINCT label) AS labels FROM v)" for n in ("trade", "co2", "marketf", "activity", "corpus", "union"))
    # reports
    out["community_report_cube"] = _report("CUBE (community_id, label)")
    out["community_report_rollup"] = _report("ROLLUP (community_id, label)")
    out["community_report_grouping_sets"] = _report("GROUPING SETS ((community_id), (label), ())")
    out["top_communities"] = detected("F2a") + "SELECT community_id, count(*) AS size FROM communities GROUP BY 1 ORDER BY size DESC, community_id LIMIT 10"
    removed = with_(graph("marketf"), peel(RULES["F3"]), "rem AS (SELECT r, count(*) AS removed FROM rounds WHERE r IS NOT NULL GROUP BY 1)")
    out["removed_running_total"] = removed + "SELECT r, removed, sum(removed) OVER (ORDER BY r)::BIGINT AS running FROM rem"
    out["round_lag"] = removed + "SELECT r, removed, removed - lag(removed) OVER (ORDER BY r) AS change FROM rem"
    a, b = with_(graph("marketf"), peel(RULES["F3"])) + "SELECT id FROM core", with_(homogenised("marketf"), peel(RuleSet.core(14))) + "SELECT id FROM core"
    out["community_diff"] = f"WITH a AS MATERIALIZED ({a}), b AS MATERIALIZED ({b}) SELECT 'both' AS part, count(*) AS n FROM (SELECT id FROM a INTERSECT SELECT id FROM b) UNION ALL SELECT 'rule only', count(*) FROM (SELECT id FROM a EXCEPT SELECT id FROM b) UNION ALL SELECT 'degree only', count(*) FROM (SELECT id FROM b EXCEPT SELECT id FROM a)"
    days = ("1997-01-01", "1998-07-01", "2000-01-01")
    at = " UNION ALL ".join(f"SELECT '{day}' AS day, * FROM ({with_(graph(f'market<{day}'), peel(RULES['AS']), COMMUNITIES)} SELECT key, community_id FROM communities WHERE label = 'C')" for day in days)
    latest = "CASE " + " ".join(f"WHEN o_orderdate >= TIMESTAMP '{day}' THEN '{day}'" for day in reversed(days)) + " END"
    out["membership_asof_orders"] = f"WITH m AS MATERIALIZED ({at}), o AS (SELECT o_orderkey, o_custkey, {latest} AS day FROM orders) SELECT o_orderkey, o.day, community_id FROM o LEFT JOIN m ON m.day = o.day AND m.key = o_custkey"
    for q, case in {"detect_trade_supersteps": "F1c", "detect_market_supersteps": "F3m"}.items():
        out[q] = detected(case) + COMM
    return out


__all__ = ["oracles"]
