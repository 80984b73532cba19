"""DuckDB SQL for the registered queries, put together from parts: graph, rules, peel, components, subsets."""

from __future__ import annotations

from ..model import CODES
from ..rules import RuleSet
from .cases import GRAPH, RULES, START


def code(kind: str) -> str:
    return f"({CODES[kind] << 48})::BIGINT"


MASK = (1 << 48) - 1
NAME = "('0x' || substr(md5({0}), 1, 11))::BIGINT"
ARCS = "arcs AS MATERIALIZED (SELECT x.src, x.dst, a.label AS src_label, b.label AS dst_label FROM (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e) x JOIN v a ON a.id = x.src JOIN v b ON b.id = x.dst)"


def _edges(parts: list[str]) -> str:
    """parts: SELECTs of a, b."""
    return "e AS MATERIALIZED (SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (" + " UNION ALL ".join(parts) + ") WHERE a <> b AND a IN (SELECT id FROM v) AND b IN (SELECT id FROM v))"


def _pair(k1: str, c1: str, k2: str, c2: str, table: str) -> str:
    return f"SELECT {code(k1)} + {c1} AS a, {code(k2)} + {c2} AS b FROM {table}"


def _vertices(parts) -> str:
    return "v AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {code(k)} + {key} AS id, {label} AS label, ({key})::BIGINT AS key FROM {table}" for k, key, label, table in parts) + ")"


def copurchase(times: int, filtered: bool = False, label: str = "p_type") -> str:
    keep = "WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F' AND o_orderpriority = '1-URGENT')" if filtered else ""
    return f"""{_vertices([("P", "p_partkey", label, "part")])},
li AS MATERIALIZED (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem {keep}),
e AS MATERIALIZED (SELECT {code("P")} + a.p AS src, {code("P")} + b.p AS dst FROM li a JOIN li b ON a.o = b.o AND a.p < b.p GROUP BY 1, 2 HAVING count(*) >= {times}), {ARCS}"""


_TRADE_V = [("C", "c_custkey", "'C'", "customer"), ("O", "o_orderkey", "'O'", "orders"), ("P", "p_partkey", "'P'", "part"), ("S", "s_suppkey", "'S'", "supplier"), ("N", "n_nationkey", "'N'", "nation"), ("R", "r_regionkey", "'R'", "region")]
_TRADE_E = [_pair("C", "o_custkey", "O", "o_orderkey", "orders"), _pair("O", "l_orderkey", "P", "l_partkey", "lineitem"), _pair("O", "l_orderkey", "S", "l_suppkey", "lineitem"), _pair("P", "l_partkey", "S", "l_suppkey", "lineitem"), _pair("C", "c_custkey", "N", "c_nationkey", "customer"), _pair("S", "s_suppkey", "N", "s_nationkey", "supplier"), _pair("N", "n_nationkey", "R", "n_regionkey", "nation")]
_EV = "(SELECT *, (props::JSON ->> '$.k')::BIGINT AS k, ('0x' || substr(md5(event_type), 1, 8))::BIGINT AS t FROM events {0})"


def _activity(where: str):
    ev = _EV.format(where)
    return [("U", "user_id", "'U'", f"(SELECT DISTINCT user_id FROM {ev})"), ("K", "k", "'K'", f"(SELECT DISTINCT k FROM {ev} WHERE k IS NOT NULL)"), ("T", "t", "'T'", f"(SELECT DISTINCT t FROM {ev})")], [_pair("U", "user_id", "K", "k", ev + " WHERE k IS NOT NULL"), _pair("U", "user_id", "T", "t", ev), _pair("K", "k", "T", "t", ev + " WHERE k IS NOT NULL")]


def _market(where: str):
    li = f"(SELECT l.*, o_custkey FROM lineitem l JOIN orders ON l_orderkey = o_orderkey {where})"
    b = "regexp_extract(p_brand, '([0-9]+)', 1)::BIGINT"
    return [("C", "c_custkey", "'C'", "customer"), ("P", "p_partkey", "'P'", "part"), ("S", "s_suppkey", "'S'", "supplier"), ("B", "b", "'B'", f"(SELECT DISTINCT {b} AS b FROM part)")], [_pair("C", "o_custkey", "P", "l_partkey", li), _pair("S", "l_suppkey", "P", "l_partkey", li), _pair("B", b, "P", "p_partkey", "part")]


def _corpus():
    lang, source = NAME.format("lang"), NAME.format("source")
    return [("D", "doc_id", "'D'", "documents"), ("L", "l", "'L'", f"(SELECT DISTINCT {lang} AS l FROM documents)"), ("H", "h", "'H'", f"(SELECT DISTINCT {source} AS h FROM documents)"), ("Q", "quality", "'Q'", "(SELECT DISTINCT quality FROM labels)"), ("X", "toxic", "'X'", "(SELECT DISTINCT toxic FROM labels)")], [_pair("D", "doc_id", "L", lang, "documents"), _pair("D", "doc_id", "H", source, "documents"), _pair("D", "doc_id", "Q", "quality", "labels"), _pair("D", "doc_id", "X", "toxic", "labels")]


def _union():
    a, c = _activity(""), _corpus()
    host, role = NAME.format("regexp_extract(url, '^[a-z]+://([^/]+)', 1)"), NAME.format("role")
    v = _TRADE_V + a[0] + c[0] + [("E", "page_id", "'E'", "pages"), ("G", "g", "'G'", f"(SELECT DISTINCT {host} AS g FROM pages)"), ("W", "conv_id", "'W'", "(SELECT DISTINCT conv_id FROM conversations)"), ("M", "conv_id * 1000 + turn", "'M'", "conversations"), ("I", "i", "'I'", f"(SELECT DISTINCT {role} AS i FROM conversations)")]
    e = _TRADE_E + a[1] + c[1] + [_pair("E", "page_id", "G", host, "pages"), _pair("W", "conv_id", "M", "conv_id * 1000 + turn", "conversations"), _pair("M", "conv_id * 1000 + turn", "I", role, "conversations"), _pair("U", "user_id", "C", "user_id", "(SELECT DISTINCT user_id FROM events)")]
    return v, e


def _built(v, e) -> str:
    return f"{_vertices(v)}, {_edges(e)}, {ARCS}"


def graph(name: str) -> str:
    if name.startswith("market<"):
        return _built(*_market(f"WHERE o_orderdate < TIMESTAMP '{name[7:]}'"))
    return {
        "trade": lambda: _built(_TRADE_V, _TRADE_E),
        "co2": lambda: copurchase(2),
        "co3": lambda: copurchase(3),
        "cof": lambda: copurchase(1, True),
        "marketf": lambda: _built(*_market("WHERE o_orderstatus = 'F'")),
        "market": lambda: _built(*_market("")),
        "activity": lambda: _built(*_activity("")),
        "purchase": lambda: _built(*_activity("WHERE event_type = 'purchase'")),
        "corpus": lambda: _built(*_corpus()),
        "union": lambda: _built(*_union()),
    }[name]()


def homogenised(name: str, labels: str = "") -> str:
    """The graph under one label."""
    where = f"WHERE label IN ({labels})" if labels else ""
    return graph(name).replace("v AS MATERIALIZED (", "v0 AS MATERIALIZED (", 1).replace(", e AS", f", v AS MATERIALIZED (SELECT id, '*' AS label, key FROM v0 {where}), e AS", 1) if ", e AS" in graph(name) else graph(name).replace("v AS MATERIALIZED (", "v0 AS MATERIALIZED (", 1).replace(",\nli AS", f",\nv AS MATERIALIZED (SELECT id, '*' AS label, key FROM v0 {where}),\nli AS", 1)


def rules(s: RuleSet) -> str:
    return "rules(sl, dl, k) AS (VALUES " + ", ".join(f"('{a}', '{b}', {k})" for a, b, k in s.rows()) + "), conc(label) AS (VALUES " + ", ".join(f"('{x}')" for x in s.concerned) + ")"


def _held(people: str, extra: str = "") -> str:
    """People whose rules hold among themselves."""
    return f"""SELECT p.id, p.label{extra} FROM {people} p LEFT JOIN rules r ON r.sl = p.label
LEFT JOIN (SELECT a.src, a.dst_label, count(*) AS c FROM ra a JOIN {people} q ON q.id = a.dst GROUP BY 1, 2) t ON t.src = p.id AND t.dst_label = r.dl
GROUP BY p.id, p.label{extra} HAVING bool_and(r.k IS NULL OR coalesce(t.c, 0) >= r.k)"""


def peel(s: RuleSet, tag: str = "") -> str:
    return f"""{rules(s)},
ra AS MATERIALIZED (SELECT a.src, a.dst, a.dst_label FROM arcs a JOIN rules r ON r.sl = a.src_label AND r.dl = a.dst_label),
peel(id, label, i, n) AS (SELECT id, label, 0, count(*) OVER () FROM v WHERE label IN (SELECT label FROM conc)
UNION ALL SELECT id, label, i, n FROM (SELECT id, label, i + 1 AS i, count(*) OVER () AS n, n AS before FROM ({_held("peel", ", p.i, p.n")})) WHERE n < before),
lastv AS MATERIALIZED (SELECT id, label FROM peel WHERE i = (SELECT max(i) FROM peel)),
ok AS MATERIALIZED ({_held("lastv")}),
rounds AS MATERIALIZED (SELECT p.id, p.label, p.id & {MASK} AS key, CASE WHEN o.id IS NULL THEN (max(p.i) + 1)::BIGINT END AS r FROM peel p LEFT JOIN ok o ON o.id = p.id GROUP BY p.id, p.label, o.id),
core AS MATERIALIZED (SELECT id, label, key FROM rounds WHERE r IS NULL)"""


COMMUNITIES = """ca AS MATERIALIZED (SELECT a.src, a.dst FROM arcs a JOIN core x ON x.id = a.src JOIN core y ON y.id = a.dst),
comp(id, low, i, tot) AS (SELECT id, id, 0, sum(id::HUGEINT) OVER () FROM core
UNION ALL SELECT id, low, i, tot FROM (SELECT id, low, i + 1 AS i, sum(low::HUGEINT) OVER () AS tot, tot AS before FROM (
SELECT p.id, p.i, p.tot, least(p.low, coalesce(min(q.low), p.low)) AS low FROM comp p LEFT JOIN ca ON ca.src = p.id LEFT JOIN comp q ON q.id = ca.dst GROUP BY p.id, p.i, p.tot, p.low)) WHERE tot < before),
communities AS MATERIALIZED (SELECT low AS community_id, c.id, core.label, core.key FROM comp c JOIN core USING (id) WHERE i = (SELECT coalesce(max(i), 0) FROM comp))"""


def with_(*parts: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(p for p in parts if p) + "\n"


def detected(case: str) -> str:
    return with_(graph(GRAPH[case]), peel(RULES[case]), COMMUNITIES)


def subsets(case: str) -> str:
    """best(q, size): the smallest community of every member of one maximal community, over all subsets."""
    return f"""home AS MATERIALIZED (SELECT id, label, key, row_number() OVER (ORDER BY id) - 1 AS b FROM communities WHERE community_id = (SELECT community_id FROM communities WHERE key = {START[case]})),
near AS MATERIALIZED (SELECT h.b, a.dst_label, sum(1::BIGINT << o.b::INT)::BIGINT AS mask FROM home h JOIN arcs a ON a.src = h.id JOIN home o ON o.id = a.dst GROUP BY 1, 2),
sets AS MATERIALIZED (SELECT range AS s FROM range(1, (1::BIGINT << (SELECT count(*)::INT FROM home)))),
bad AS MATERIALIZED (SELECT DISTINCT s FROM sets JOIN home h ON (s >> h.b::INT) & 1 = 1 JOIN rules r ON r.sl = h.label LEFT JOIN near n ON n.b = h.b AND n.dst_label = r.dl WHERE bit_count(s & coalesce(n.mask, 0)) < r.k),
good AS MATERIALIZED (SELECT s FROM sets WHERE s NOT IN (SELECT s FROM bad)),
best AS MATERIALIZED (SELECT h.key AS q, min(bit_count(s))::INT AS size FROM good JOIN home h ON (s >> h.b::INT) & 1 = 1 GROUP BY h.key)"""


SIM = """n AS MATERIALIZED (SELECT src AS id, dst_label, count(*) AS n FROM arcs GROUP BY 1, 2)"""


def similarity(pairs: str) -> str:
    """(u, v, sim) for the pairs given as SELECT u, v."""
    return f"""pr AS MATERIALIZED ({pairs}), {SIM},
sides2 AS (SELECT pr.u, pr.v, n.dst_label, n.n AS x, 0 AS y FROM pr JOIN n ON n.id = pr.u UNION ALL SELECT pr.u, pr.v, n.dst_label, 0, n.n FROM pr JOIN n ON n.id = pr.v),
cmp AS (SELECT u, v, dst_label, sum(x) AS x, sum(y) AS y FROM sides2 GROUP BY 1, 2, 3),
sims AS MATERIALIZED (SELECT u, v, sum(least(x, y)) / sum(greatest(x, y))::DOUBLE AS sim FROM cmp GROUP BY 1, 2)"""


TRUTH = f"""big AS MATERIALIZED (SELECT o FROM li GROUP BY o HAVING count(*) >= 6),
truth AS MATERIALIZED (SELECT o AS group_id, {code("P")} + p AS id FROM li WHERE o IN (SELECT o FROM big))"""

MINED = """m AS MATERIALIZED (SELECT t.group_id, t.id, v.label FROM truth t JOIN v USING (id)),
inn AS (SELECT m.group_id, a.src, a.src_label, a.dst_label, count(*) AS n FROM m JOIN arcs a ON a.src = m.id JOIN m o ON o.group_id = m.group_id AND o.id = a.dst GROUP BY 1, 2, 3, 4),
mined AS MATERIALIZED (SELECT i.group_id, i.src_label, i.dst_label, min(n)::INT AS k FROM inn i GROUP BY 1, 2, 3 HAVING count(*) = (SELECT count(*) FROM m WHERE m.group_id = i.group_id AND m.label = i.src_label))"""

F1 = """na AS (SELECT found_id, count(*) AS a FROM found GROUP BY 1), nb AS (SELECT group_id, count(*) AS b FROM truth GROUP BY 1),
f1 AS MATERIALIZED (SELECT found_id, group_id, 2 * count(*) / (any_value(a) + any_value(b))::DOUBLE AS f1 FROM found JOIN truth USING (id) JOIN na USING (found_id) JOIN nb USING (group_id) GROUP BY 1, 2),
best AS MATERIALIZED (SELECT found_id, group_id, f1 FROM (SELECT *, row_number() OVER (PARTITION BY found_id ORDER BY f1 DESC, group_id) AS nth FROM f1) WHERE nth = 1)"""


def oracle_sql() -> dict[str, str]:
    from .oracles import oracles

    return oracles()
