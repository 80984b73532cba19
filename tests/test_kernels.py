"""In-memory algorithms against brute force, on hand-made and random graphs."""

import random

import numpy as np
import pytest

from typedcom.operators import kernels as K

T7 = (dict(zip([0, 1, 4], "bbb", strict=True)) | dict.fromkeys([2, 3, 5, 6, 7], "a"), [(0, 1), (0, 2), (0, 3), (0, 5), (1, 3), (1, 6), (2, 3), (2, 5), (3, 6), (3, 7), (4, 5), (4, 7), (5, 6)], [("a", "b", 1), ("b", "a", 1), ("a", "a", 1)])


def drawn(r):
    labels = "abc"
    n, p = r.randint(3, 10), r.choice([0.3, 0.5])
    label = {i: r.choice(labels) for i in range(n)}
    edges = [(i, j) for j in range(n) for i in range(j) if r.random() < p]
    rules = [(x, y, r.randint(1, 2)) for x in labels for y in labels if r.random() < 0.4] or [("a", "b", 1)]
    return label, edges, rules


def test_papers_and_authors():
    label = {f"A{i}": "A" for i in range(1, 6)} | {f"P{i}": "P" for i in range(1, 5)}
    ids = {v: i for i, v in enumerate(sorted(label))}
    edges = [(f"A{i}", p) for i in (1, 2, 3) for p in ("P1", "P2")] + [("A4", "P2"), ("A4", "P3"), ("A4", "P4"), ("A5", "P3"), ("A5", "P4")]
    g = K.Graph.of({ids[v]: x for v, x in label.items()}, [(ids[a], ids[b]) for a, b in edges], [("A", "P", 2), ("P", "A", 3)])
    r = {v: K.peel(g)[ids[v]] for v in label}
    assert (r["P3"], r["P4"], r["A4"], r["A5"]) == (1, 1, 2, 2)
    assert {v for v, x in r.items() if x == K.INF} == {"A1", "A2", "A3", "P1", "P2"}
    one = lambda k: K.Graph.of(dict.fromkeys(ids.values(), "*"), [(ids[a], ids[b]) for a, b in edges], [("*", "*", k)])
    assert len(K.survivors(one(2), one(2).label)) == 9 and not K.survivors(one(3), one(3).label)


def test_team():
    label = {0: "M", 1: "E", 2: "E", 3: "E"}
    g = K.Graph.of(label, [(0, 1), (0, 2), (0, 3), (1, 2), (2, 3)], [("E", "E", 1), ("M", "E", 3)])
    assert len(K.exact(g, K.home(g, 0), 0)[0]) == 4 and len(K.exact(g, K.home(g, 1), 1)[0]) == 2


def test_greedy_can_miss_the_optimum():
    g = K.Graph.of(*T7)
    r = K.home(g, 0)
    assert len(r) == 8 and len(K.exact(g, r, 0)[0]) == 3 and len(K.greedy(g, r, 0)) == 4


def test_path_peels_from_both_ends():
    for n in (9, 10):
        g = K.Graph.of(dict.fromkeys(range(n), "x"), [(i, i + 1) for i in range(n - 1)], [("x", "x", 2)])
        r = K.peel(g)
        assert max(r.values()) == 5


@pytest.mark.parametrize("seed", range(40))
def test_random_graphs(seed):
    r = random.Random(seed)
    label, edges, rules = drawn(r)
    g = K.Graph.of(label, edges, rules)
    assert not K.violations(g, K.peel(g))
    for q in sorted(g.label):
        home = K.home(g, q)
        if home:
            best, proven = K.exact(g, home, q)
            assert proven and len(best) == K.brute(g, home, q)
            assert K.minimal(g, K.greedy(g, home, q), q)
        for prune in (True, False):
            runs = [K.Search(g, q, i, prune, m) for i, m in ((True, "literal"), (False, "literal"), (True, "jump"))]
            assert len({(s.run(), tuple(s.order), tuple(sorted(s.rounds.items()))) for s in runs}) == 1
            assert (runs[0].status == "found") == bool(home)
            if home:
                found = runs[0].answer()
                assert q in found and all(g.qualified(v, found) for v in found) and K.minimal(g, found, q) and K.reach(g, found, q) == found


@pytest.mark.parametrize("seed", range(60))
def test_index_under_changes(seed):
    r = random.Random(seed)
    label, edges, rules = drawn(r)
    now = set(edges)
    for mode in ("literal", "jump"):
        g = K.Graph.of(label, now, rules)
        rounds = K.peel(g)
        for _ in range(12):
            a, b = sorted(r.sample(sorted(label), 2))
            if a not in g.label or b not in g.label:
                continue
            before = dict(rounds)
            if b in g.adj[a]:
                g.adj[a].remove(b)
                g.adj[b].remove(a)
                K.lower_rounds(g, rounds, [a, b])
                assert all(rounds[v] <= before[v] for v in rounds)
            else:
                g.adj[a].append(b)
                g.adj[b].append(a)
                K.raise_rounds(g, rounds, [a, b], mode)
                assert all(rounds[v] >= before[v] for v in rounds)
            assert rounds == K.peel(g)


def test_ring_jump_is_linear():
    for n in (10, 40, 160):
        g = K.Graph.of(dict.fromkeys(range(n), "x"), [(i, i + 1) for i in range(n - 1)], [("x", "x", 2)])
        r = K.peel(g)
        g.adj[0].append(n - 1)
        g.adj[n - 1].append(0)
        assert K.raise_rounds(g, r, [0, n - 1], "jump") <= 2 * n and set(r.values()) == {K.INF}


@pytest.mark.parametrize("seed", range(25))
def test_clique_reduction(seed):
    from itertools import combinations

    r = random.Random(seed)
    adj = {i: set() for i in range(7)}
    for i, j in combinations(range(7), 2):
        if r.random() < 0.5:
            adj[i].add(j)
            adj[j].add(i)
    for k in (2, 3, 4):
        assert K.has_clique({v: sorted(x) for v, x in adj.items()}, k) == any(all(b in adj[a] for a, b in combinations(c, 2)) for c in combinations(range(7), k))


def test_search_survives_changes():
    for seed in range(40):
        r = random.Random(seed)
        label, edges, rules = drawn(r)
        now = {tuple(sorted(e)) for e in edges}
        g = K.Graph.of(label, now, rules)
        for q in sorted(g.label)[:1]:
            s = K.Search(g, q)
            s.run()
            for _ in range(5):
                inside = sorted(g.label)
                dels = [e for e in sorted(now) if r.random() < 0.15 and e[0] in g.label and e[1] in g.label]
                adds = [(a, b) for a in inside for b in inside if a < b and (a, b) not in now and r.random() < 0.1]
                for a, b in dels:
                    g.adj[a].remove(b)
                    g.adj[b].remove(a)
                for a, b in adds:
                    g.adj[a].append(b)
                    g.adj[b].append(a)
                now = (now - set(dels)) | set(adds)
                s.change(adds, dels)
                status = s.run()
                fresh = K.Graph.of(label, now, rules)
                assert K.peel(fresh, set(s.rounds)) == s.rounds
                assert (status == "found") == bool(K.home(fresh, q))


def test_arrays_peel_and_join_like_sets():
    r = random.Random(11)
    for _ in range(40):
        label = {i: r.choice("abc") for i in range(25)}
        edges = {(i, j) for j in range(25) for i in range(j) if r.random() < 0.15}
        rules = [("a", "b", 1), ("b", "a", 1), ("b", "b", 2), ("c", "a", 1)][: r.randint(0, 4)]
        g = K.Graph.of(label, edges, rules, "abc")
        code = {x: i for i, x in enumerate("abc")}
        rows = [(a, b, code[label[a]]) for x, y in edges for a, b in ((x, y), (y, x))] + [(v, -1, code[label[v]]) for v in label]
        src, dst, c = (np.array(x) for x in zip(*rows))
        ids, rounds = K.peel_arrays(src, dst, c, [(code[x], code[y], k) for x, y, k in rules])
        assert {int(v): K.INF if x == 0 else int(x) for v, x in zip(ids, rounds)} == K.peel(g)
        left = K.survivors(g, label)
        inner = [(a, b) for a, b, _ in rows if a in left and (b in left or b < 0)]
        if inner:
            ids, low = K.join_arrays(*(np.array(x) for x in zip(*inner)))
            assert dict(zip(ids.tolist(), low.tolist())) == K.component_ids(g, left)


def test_first_fit_leaves_a_minimal_community():
    r = random.Random(2)
    for _ in range(150):
        g = K.Graph.of(*drawn(r))
        for q in sorted(g.label)[:4]:
            home = K.home(g, q)
            if home:
                m = K.first_fit(g, home, q, 0)
                assert q in m and m <= home and all(g.qualified(v, m) for v in m) and K.reach(g, m, q) == m and K.minimal(g, m, q)
                assert K.first_fit(g, home, q, len(home)) == home


def test_a_kept_search_follows_changes():
    """Random changes: rounds inside the probed set are those of a fresh peel, the status is right."""
    r = random.Random(12)
    for indexed in (True, False):
        for _ in range(60):
            label, edges, rules = drawn(r)
            edges = {tuple(sorted(e)) for e in edges}
            pairs = [(a, b) for b in label for a in label if a < b]
            g = K.Graph.of(label, edges, rules, "abc")
            q = r.choice(sorted(g.label)) if g.label else None
            if q is None:
                continue
            se = K.Search(g, q, indexed, mode=r.choice(["literal", "jump"]))
            se.run()
            for _ in range(3):
                dels = set(r.sample(sorted(edges), min(2, len(edges))))
                adds = {e for e in r.sample(pairs, min(3, len(pairs))) if e not in edges}
                edges = (edges | adds) - dels
                new = K.Graph.of(label, edges, rules, "abc")
                se.g.adj = new.adj
                se.change(sorted(adds), sorted(dels))
                se.run()
                assert se.rounds == K.peel(new, set(se.rounds)) and (se.status == "found") == (q in K.survivors(new, new.label))
