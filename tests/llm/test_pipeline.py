"""Every stage of the pipeline against a plain version, on the documents of the smallest tables."""

import math
from collections import Counter, defaultdict
from itertools import combinations

import pytest

from typedcom.llm import langid, mixing, packing, pii

corpus_pipeline = pytest.importorskip("corpus_pipeline")


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def stage(name):
    return dict(corpus_pipeline.STAGES)[name]


def test_stage_names():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "near_duplicates", "personal_data", "mixing", "packing"]


def test_language(spark, docs, sf):
    net = langid.fit(docs)
    want = sorted(r["doc_id"] for r in docs.collect() if r["text"] and langid.has_letter(r["text"]) and langid.predict(net, [r["text"].encode()]).max() >= 0.5)
    got = stage("language")(spark, docs, sf)
    assert sorted(r["doc_id"] for r in got.collect()) == want and got.columns == docs.columns


def test_near_duplicates(spark, docs, sf):
    shingles = {}
    for r in docs.collect():
        w = r["text"].encode().lower().split()
        shingles[r["doc_id"]] = {b" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))}
    near = {(a, b) for a, b in combinations(sorted(shingles), 2) if shingles[a] & shingles[b] and len(shingles[a] & shingles[b]) >= 0.8 * len(shingles[a] | shingles[b])}
    low = {i: i for i in shingles}
    for _ in low:
        for a, b in near:
            low[a] = low[b] = min(low[a], low[b])
    want = {i for i in low if low[i] == i}
    got = {r["doc_id"] for r in stage("near_duplicates")(spark, docs, sf).collect()}
    assert got == want


def test_personal_data(spark, docs, sf):
    w, move = pii.trained()
    want = {r["doc_id"]: pii.masked(r["text"], pii.find(r["text"], w, move)[1]) for r in docs.collect()}
    got = stage("personal_data")(spark, docs, sf).collect()
    assert {r["doc_id"]: r["text"] for r in got} == want and all(r["n_chars"] == len(r["text"]) for r in got)
    assert not any(pii.base_spans(t) for t in want.values())


def test_mixing(spark, docs, sf):
    import hashlib

    by = defaultdict(list)
    for r in docs.collect():
        key = int(hashlib.md5(f"{mixing.SEED}{r['doc_id']}".encode()).hexdigest()[:8], 16)
        by[r["source"]].append((key, r["doc_id"], len(r["text"].encode().split())))
    size = {s: sum(n for *_, n in x) for s, x in by.items()}
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(sorted(size))}
    stopped, goal = set(), {}
    while True:  # reshare until none is above its stop
        level = (1.5 * sum(size.values()) - sum(2 * size[s] for s in stopped)) / sum(weight[s] for s in size if s not in stopped)
        over = {s for s in size if s not in stopped and weight[s] * level > 2 * size[s]}
        if not over:
            break
        stopped |= over
    goal = {s: 2 * size[s] if s in stopped else weight[s] * level for s in size}
    want = Counter()
    for s, x in by.items():
        rounds = math.floor(goal[s] / size[s])
        rest, at = round(goal[s] - rounds * size[s]), 0
        for _, doc, n in sorted(x):
            want[doc] += rounds + (at < rest)
            at += n
    got = Counter(r["doc_id"] for r in stage("mixing")(spark, docs, sf).collect())
    assert got == +want


def test_run(spark, docs, sf):
    out = corpus_pipeline.run(spark, sf).collect()
    by = defaultdict(list)
    for r in out:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for o, n in sorted(places):
            assert o == at
            at += n
        assert at <= packing.CAPACITY
    assert len(by) <= -(-sum(r["length"] for r in out) // packing.CAPACITY) + 2


def test_stages_on_odd_rows(spark, docs):
    """Empty tables, null columns, repeated rows and columns named like those inside."""
    some = docs.orderBy("doc_id").limit(12)
    odd = some.unionByName(some.limit(3)).unionByName(spark.createDataFrame([(None, None, None, None, None), (5000, None, "en", "s", 0), (5001, "", None, None, 0), (5002, " \n", "en", "s", 2), (None, "a b c d e f", None, None, 11)], docs.schema))
    more = odd.selectExpr("*", "1 AS size", "'x' AS component_id", "2 AS key", "3 AS n", "4 AS bucket", "5 AS token")
    n = odd.count()
    for name, f in corpus_pipeline.STAGES:
        assert f(spark, odd.limit(0), "").count() == 0, name
        got = f(spark, more, "")
        if name != "packing":
            assert got.columns == more.columns, name
        rows = got.collect()
        assert {"language": len(rows) <= n, "near_duplicates": len(rows) <= n - 3, "personal_data": len(rows) == n, "mixing": len(rows) > 0, "packing": len(rows) >= n}[name], (name, len(rows))
    left = stage("near_duplicates")(spark, more, "").collect()
    ids = [r["doc_id"] for r in left if r["doc_id"] is not None]
    assert len(ids) == len(set(ids)) and sum(r["doc_id"] is None for r in left) == 2
