"""Algorithms on one graph in memory: plain Python, no Spark, used inside grouped tasks and by tests.

Graph sides: `label` maps a vertex to its label, `adj` to its neighbours, `need` a label to its rules
(dst label, k).  Sets of vertices stand for induced subgraphs.  Ties go to the smallest id.
"""

from __future__ import annotations

import time
from collections import defaultdict, deque
from itertools import combinations

import numpy as np

INF = 1 << 60


class Graph:
    def __init__(self, label: dict, adj: dict, rules, concerned):
        self.need: dict = defaultdict(list)
        for s, d, k in rules:
            self.need[s].append((d, k))
        self.concerned = set(concerned)
        self.label = {v: x for v, x in label.items() if x in self.concerned}
        self.adj = {v: [u for u in adj.get(v, ()) if u in self.label] for v in self.label}

    @classmethod
    def of(cls, label: dict, edges, rules, concerned=()) -> "Graph":
        adj: dict = defaultdict(list)
        for a, b in edges:
            adj[a].append(b)
            adj[b].append(a)
        return cls(label, adj, rules, {*concerned, *(x for s, d, _ in rules for x in (s, d))})

    def counts(self, v, inside) -> dict:
        out: dict = defaultdict(int)
        for u in self.adj[v]:
            if u in inside:
                out[self.label[u]] += 1
        return out

    def qualified(self, v, inside) -> bool:
        if not self.need[self.label[v]]:
            return True
        c = self.counts(v, inside)
        return all(c[d] >= k for d, k in self.need[self.label[v]])


def peel(g: Graph, inside=None) -> dict:
    """Removal round of every vertex, INF for survivors: rounds of notices on counters."""
    inside = set(g.label if inside is None else inside)
    slack = {}
    for v in inside:
        if g.need[g.label[v]]:
            c = g.counts(v, inside)
            slack[v] = {d: c[d] - k for d, k in g.need[g.label[v]]}
    rounds = dict.fromkeys(inside, INF)
    fallen, i = [v for v, s in slack.items() if min(s.values()) < 0], 0
    while fallen:
        i += 1
        for v in fallen:
            rounds[v] = i
        nxt = set()
        for v in fallen:
            x = g.label[v]
            for u in g.adj[v]:
                if rounds.get(u) == INF and x in slack.get(u, ()):
                    slack[u][x] -= 1
                    if slack[u][x] < 0:
                        nxt.add(u)
        fallen = sorted(nxt)
    return rounds


def _ranges(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """All numbers of the ranges [start, start + size), one after the other."""
    return np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + np.repeat(start, size)


def peel_arrays(src: np.ndarray, dst: np.ndarray, src_label: np.ndarray, rules) -> tuple[np.ndarray, np.ndarray]:
    """Ids and removal rounds (0 for survivors) of a graph given as arcs in both directions, dst -1 for a vertex without any.

    Labels and the rules' labels are codes from 0.  The same rounds as peel(), a round at a time on arrays.
    """
    ids, a = np.unique(src, return_inverse=True)
    label = np.zeros(len(ids), np.int64)
    label[a] = src_label
    real = dst >= 0
    a, b = a[real], np.searchsorted(ids, dst[real])
    slack = np.full((len(rules), len(ids)), np.int64(1) << 40)
    for r, (s, d, k) in enumerate(rules):
        own = label == s
        slack[r, own] = np.bincount(a[label[b] == d], minlength=len(ids))[own] - k
    order = np.argsort(b, kind="stable")
    to, size = a[order], np.bincount(b, minlength=len(ids))
    start = np.cumsum(size) - size
    rounds, i = np.zeros(len(ids), np.int64), 0
    fallen = np.flatnonzero((slack < 0).any(axis=0)) if len(rules) else np.zeros(0, np.int64)
    while len(fallen):
        i += 1
        rounds[fallen] = i
        told, what = to[_ranges(start[fallen], size[fallen])], np.repeat(label[fallen], size[fallen])
        seen = np.unique(told)
        for r, (_, d, _) in enumerate(rules):
            np.subtract.at(slack[r], told[what == d], 1)
        fallen = seen[(rounds[seen] == 0) & (slack[:, seen] < 0).any(axis=0)]
    return ids, rounds


def core_arrays(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids and core numbers of a graph given as arcs in both directions, dst -1 for a vertex without any."""
    ids, a = np.unique(src, return_inverse=True)
    real = dst >= 0
    a, b = a[real], np.searchsorted(ids, dst[real])
    order = np.argsort(a, kind="stable")
    to, size = b[order], np.bincount(a, minlength=len(ids))
    start, left = np.cumsum(size) - size, size.copy()
    core, d = np.full(len(ids), -1, np.int64), 0
    stand = np.arange(len(ids))
    while len(stand):
        d = max(d, int(left[stand].min()))
        fallen = stand[left[stand] <= d]
        while len(fallen):
            core[fallen] = d
            told = to[_ranges(start[fallen], size[fallen])]
            np.subtract.at(left, told, 1)
            seen = np.unique(told)
            fallen = seen[(core[seen] < 0) & (left[seen] <= d)]
        stand = stand[core[stand] < 0]
    return ids, core


def join_arrays(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids and the least id that each reaches, for edges (a, b); b -1 for a vertex without any."""
    ids = np.unique(np.concatenate([a, b[b >= 0]]))
    x, y = np.searchsorted(ids, a[b >= 0]), np.searchsorted(ids, b[b >= 0])
    root = np.arange(len(ids))
    while len(x):
        low = np.minimum(root[x], root[y])
        new = root.copy()
        np.minimum.at(new, root[x], low)  # the roots hang below each other
        np.minimum.at(new, root[y], low)
        while not np.array_equal(up := new[new], new):
            new = up
        root = new[root]
        open_ = root[x] != root[y]
        x, y = x[open_], y[open_]
    return ids, ids[root]


def survivors(g: Graph, inside) -> set:
    return {v for v, r in peel(g, inside).items() if r == INF}


def reach(g: Graph, inside, q) -> set:
    """The connected component of q."""
    if q not in inside:
        return set()
    seen, todo = {q}, [q]
    while todo:
        for u in g.adj[todo.pop()]:
            if u in inside and u not in seen:
                seen.add(u)
                todo.append(u)
    return seen


def component_ids(g: Graph, inside) -> dict:
    out: dict = {}
    for v in sorted(inside):
        if v not in out:
            out |= dict.fromkeys(reach(g, inside, v), v)
    return out


def home(g: Graph, q) -> set:
    return reach(g, survivors(g, g.label), q)


def drag(g: Graph, r: set, v, q) -> set:
    """What leaves r with v so that a community of q, or nothing, remains."""
    left = reach(g, survivors(g, r - {v}), q) if v != q else set()
    return r - left


def drags(g: Graph, r: set, q) -> dict:
    return {v: drag(g, r, v, q) for v in sorted(r)}


def minimal(g: Graph, r: set, q) -> bool:
    return all(q in d for d in drags(g, r, q).values())


def greedy(g: Graph, r: set, q) -> set:
    """Drops the largest drag set without q until none is left."""
    r = set(r)
    while r:
        best = None
        for v in sorted(r):
            if v != q:
                d = drag(g, r, v, q)
                if q not in d and (best is None or len(d) > len(best)):
                    best = d
        if best is None:
            return r
        r -= best
    return r


def first_fit(g: Graph, r: set, q, until: int) -> set:
    """Drops the cascade of the first vertex that can go, of largest id, until at most `until` are left or none can go.

    Counters are kept, so a vertex that can't go costs its cascade only; once refused, it is refused for good,
    as what is left only shrinks.
    """
    r = set(r)
    slack = {v: {d: n - k for d, k in g.need[g.label[v]] for n in (g.counts(v, r)[d],)} for v in r}
    for v in sorted(r, reverse=True):
        if len(r) <= until:
            break
        if v == q or v not in r:
            continue
        fell, todo, less = {v}, [v], defaultdict(int)
        while todo and q not in fell:
            x = todo.pop()
            for u in g.adj[x]:
                if u in r and u not in fell and g.label[x] in slack[u]:
                    less[u, g.label[x]] += 1
                    if slack[u][g.label[x]] < less[u, g.label[x]]:
                        fell.add(u)
                        todo.append(u)
        if q in fell:
            continue
        left = reach(g, r - fell, q)
        for x in r - left:
            for u in g.adj[x]:
                if u in left and g.label[x] in slack[u]:
                    slack[u][g.label[x]] -= 1
        r = left
    return r


def exact(g: Graph, r: set, q, nodes: int = 200_000, seconds: float = 60.0) -> tuple[set, bool]:
    """A smallest community of q inside r, and whether that is proven.

    Branch and bound: some vertex is either dropped, with its drag set, or kept for good; what must
    be kept bounds the size from below.  The greedy answer is the first bound.
    """
    best, until, count = greedy(g, r, q), time.monotonic() + seconds, 0
    stack, proven = [(frozenset(r), frozenset([q]))], True
    seen = set()
    while stack:
        now, kept = stack.pop()
        count += 1
        if count > nodes or time.monotonic() > until:
            proven = False
            break
        if len(kept) >= len(best) or (now, kept) in seen:
            continue
        seen.add((now, kept))
        free = None
        stuck = set(kept)
        for v in sorted(now - kept):
            d = drag(g, set(now), v, q)
            if d & stuck:  # it can't go without a kept one
                stuck.add(v)
            elif free is None:
                free = (v, d)
        if len(stuck) >= len(best):
            continue
        if free is None:
            if len(now) < len(best):
                best = set(now)
            continue
        if len(now) < len(best):
            best = set(now)
        v, d = free
        stack.append((now, frozenset(stuck | {v})))
        stack.append((now - d, frozenset(stuck)))
    return best, proven


def brute(g: Graph, inside, q) -> int:
    """Size of a smallest community of q, over all subsets."""
    rest = sorted(set(inside) - {q})
    for n in range(1, len(rest) + 2):
        for c in combinations(rest, n - 1):
            s = {q, *c}
            if all(g.qualified(v, s) for v in s):
                return n
    return 0


# removal rounds as an index


def calc_round(g: Graph, v, rounds: dict) -> int:
    """1 + the least, over v's rules, k-th largest round among its neighbours of the wanted label in the index."""
    rules = g.need[g.label[v]]
    if not rules:
        return INF
    by: dict = defaultdict(list)
    for u in g.adj[v]:
        if u in rounds:
            by[g.label[u]].append(rounds[u])
    out = INF
    for d, k in rules:
        near = sorted(by[d], reverse=True)
        out = min(out, near[k - 1] if len(near) >= k else 0)
    return INF if out >= INF or out + 1 > len(rounds) else out + 1


def init_round(g: Graph, q) -> int:
    """The round of q alone: never, if q needs nobody."""
    return 1 if g.need[g.label[q]] else INF


def raise_rounds(g: Graph, rounds: dict, seeds, mode: str = "literal") -> int:
    """Restores the index after insertions near the seeds; returns the recomputations.

    literal: increases travel as messages; one from r0 to r1 concerns a neighbour with r0 < r <= r1.
    jump: the region that could rise is lifted to INF and peeled again, which avoids rising one by
    one around a new community.
    """
    work = 0
    if mode == "jump":
        region, todo = set(), [s for s in seeds if s in rounds and rounds[s] < INF]
        while todo:
            v = todo.pop()
            if v not in region:
                region.add(v)
                todo += [u for u in g.adj[v] if u in rounds and rounds[u] < INF and u not in region]
        for v in region:
            rounds[v] = INF
        todo = deque(sorted(region))
        queued = set(region)
        while todo:
            v = todo.popleft()
            queued.discard(v)
            work += 1
            old, new = rounds[v], calc_round(g, v, rounds)
            if new < old:
                rounds[v] = new
                for u in g.adj[v]:
                    if u in region and u not in queued and rounds[u] > new + 1:
                        queued.add(u)
                        todo.append(u)
        return work
    todo = deque(sorted(s for s in seeds if s in rounds))
    while todo:
        v = todo.popleft()
        if rounds[v] == INF:
            continue
        work += 1
        old, new = rounds[v], calc_round(g, v, rounds)
        if new > old:
            rounds[v] = new
            todo += [u for u in g.adj[v] if u in rounds and old < rounds[u] <= new]
    return work


def lower_rounds(g: Graph, rounds: dict, seeds) -> int:
    """Restores the index after deletions near the seeds: a fall to r1 concerns a neighbour with r > r1 + 1."""
    todo, work = deque(sorted(s for s in seeds if s in rounds)), 0
    while todo:
        v = todo.popleft()
        work += 1
        old, new = rounds[v], calc_round(g, v, rounds)
        if new < old:
            rounds[v] = new
            todo += [u for u in g.adj[v] if u in rounds and rounds[u] > new + 1]
    return work


# local search


class Search:
    """Local expansion from q, one state that can be put down, taken up again, and kept under changes.

    fetch(v) gives v's neighbours, full(v) its neighbour counts by label in the whole graph.  fetch
    may raise where they are not known yet: the search is then where it was before that step.
    """

    #: Vertices of an answer among whose cascades the largest is looked for.
    SHRUNK = 200
    KEPT = ("rounds", "order", "dead", "slack", "links", "dist", "pending", "status")

    def __init__(self, g: Graph, q, indexed: bool = True, prune: bool = True, mode: str = "literal", fetch=None, full=None, kept: dict | None = None):
        self.g, self.q, self.indexed, self.prune, self.mode = g, q, indexed, prune, mode
        self.fetch = fetch or (lambda v: g.adj.get(v, []))
        self.full = full or (lambda v: self._counts_everywhere(v))
        self.rounds: dict = {}
        self.order: list = []
        self.dead: set = set()
        self.slack: dict = {}
        self.links: dict = defaultdict(int)
        self.dist: dict = {}
        self.pending: list = []  # candidates that can't hold, whose neighbours have not been told
        self.status = "open"
        if kept is not None:
            for k, v in kept.items():
                setattr(self, k, v)
        elif q not in g.label:
            self.status = "empty"
        else:
            self.links[q], self.dist[q] = 1, 0
            self._look([q])

    def kept(self) -> dict:
        return {k: getattr(self, k) for k in self.KEPT}

    def watched(self) -> list:
        """A change of the graph with no end among these leaves the search as it is."""
        return sorted({self.q, *self.links})

    def _counts_everywhere(self, v) -> dict:
        out: dict = defaultdict(int)
        for u in self.g.adj.get(v, ()):
            out[self.g.label[u]] += 1
        return out

    def _look(self, new) -> None:
        """Counters of new candidates."""
        if not self.prune:
            return
        for v in new:
            if v in self.slack or v in self.dead:
                continue
            c = self.full(v)
            self.slack[v] = {d: c.get(d, 0) - k for d, k in self.g.need[self.g.label[v]]}
            if any(s < 0 for s in self.slack[v].values()):
                self.pending.append(v)

    def _spread(self) -> None:
        """The dead among the candidates tell the others."""
        while self.pending:
            v = self.pending[-1]
            near = () if v in self.dead else self.fetch(v)
            self.pending.pop()
            if v in self.dead:
                continue
            self.dead.add(v)
            x = self.g.label[v]
            for u in near:
                if u in self.slack and u not in self.dead and x in self.slack[u]:
                    self.slack[u][x] -= 1
                    if self.slack[u][x] < 0:
                        self.pending.append(u)

    def candidates(self) -> list:
        return [v for v in self.links if v not in self.rounds and v not in self.dead]

    def best(self):
        """The candidate with most links per distance; ties by id."""
        c = self.candidates()
        return max(c, key=lambda v: (self.links[v] / max(self.dist[v], 1), -v)) if c else None

    def add(self, v) -> None:
        near = [u for u in self.fetch(v) if u in self.g.label]
        self.order.append(v)
        self.rounds[v] = 0
        fresh = []
        for u in near:
            if u not in self.rounds:
                if u not in self.dist:
                    fresh.append(u)
                self.links[u] += 1
                self.dist[u] = min(self.dist.get(u, INF), self.dist[v] + 1)
        self._look(fresh)
        if self.indexed:
            raise_rounds(self.g, self.rounds, [v], self.mode)
        else:
            self.rounds = peel(self.g, set(self.rounds))

    def run(self, limit: int | None = None) -> str:
        while self.status == "open":
            self._spread()
            if self.q in self.dead:
                self.status = "empty"
            elif self.rounds.get(self.q) == INF:
                self.status = "found"
            elif (v := self.best()) is None:
                self.status = "empty"
            elif limit is not None and len(self.rounds) >= limit:
                self.status = "limit"
            else:
                self.add(v)
        return self.status

    def answer(self, shrink: str = "greedy") -> set:
        if self.status != "found":
            return set()
        r = reach(self.g, {v for v, x in self.rounds.items() if x == INF}, self.q)
        r = first_fit(self.g, r, self.q, self.SHRUNK)  # larger ones: the best of all cascades costs their square
        if len(r) > self.SHRUNK:
            return r  # none can go any more
        return exact(self.g, r, self.q)[0] if shrink == "exact" else greedy(self.g, r, self.q)

    def change(self, adds, dels) -> None:
        """Brings the state up to date; g has the changes already, adds were not edges before, dels were; run() goes on from there.

        Rounds inside the probed set follow insertions first, on the graph that still has the deleted
        edges, then deletions.  Candidates and their counters are made anew, as changes outside the
        probed set can revive or kill them.
        """
        inside = lambda e: e[0] in self.rounds and e[1] in self.rounds
        own_adds, own_dels = [e for e in adds if inside(e)], [e for e in dels if inside(e)]
        adj = self.g.adj
        if self.indexed:
            if own_adds:
                for a, b in own_dels:
                    adj[a].append(b)
                    adj[b].append(a)
                raise_rounds(self.g, self.rounds, sorted({v for e in own_adds for v in e}), self.mode)
                for a, b in own_dels:
                    adj[a].remove(b)
                    adj[b].remove(a)
            if own_dels:
                lower_rounds(self.g, self.rounds, sorted({v for e in own_dels for v in e}))
        keep = reach(self.g, set(self.rounds), self.q)
        # those cut off go: it changes no round of those that stay; a round beyond the size is none
        self.rounds = {v: INF if r > len(keep) else r for v, r in self.rounds.items() if v in keep}
        if not self.indexed:
            self.rounds = peel(self.g, keep)
        self.order = [v for v in self.order if v in keep]
        self.links, self.dist, self.slack, self.dead, self.pending = defaultdict(int), {self.q: 0}, {}, set(), []
        self.links[self.q] = 1
        todo = deque([self.q] if self.q in self.rounds else [])
        while todo:
            v = todo.popleft()
            for u in adj[v]:
                self.links[u] += 1
                if u not in self.dist:
                    self.dist[u] = self.dist[v] + 1
                    if u in self.rounds:
                        todo.append(u)
        self.status = "open" if self.q in self.g.label else "empty"
        if self.status == "open":
            self._look(sorted(self.links))


def violations(g: Graph, rounds: dict) -> list:
    """Vertices whose round is not what their neighbours' rounds say."""
    return [v for v in rounds if calc_round(g, v, rounds) != rounds[v]]


def has_clique(adj: dict, k: int) -> bool:
    """Whether a k-clique exists, by a search for a community of k + 1 around an added apex joined to all."""
    apex = max(adj, default=0) + 1
    label = dict.fromkeys(adj, "a") | {apex: "b"}
    edges = [(a, b) for a in adj for b in adj[a] if a < b] + [(apex, v) for v in adj]
    g = Graph.of(label, edges, [("b", "a", k)] + ([("a", "a", k - 1)] if k > 1 else []))
    r = home(g, apex)
    return bool(r) and len(exact(g, r, apex)[0]) == k + 1


def min_core(g: Graph) -> set:
    """A smallest community over all query vertices."""
    best: set = set()
    for q in sorted(survivors(g, g.label)):
        r, _ = exact(g, home(g, q), q)
        if r and (not best or len(r) < len(best)):
            best = r
    return best
