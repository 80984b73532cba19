"""Document log-likelihood from a gated recurrent language model with a class-factored softmax.

Counts: every token of every training text is counted, by workers in part and then by one shuffle
of distinct words.  The counts give the base score, the shortlist and its classes, the output
biases the model starts from, and the distribution of all words outside the shortlist.

Model: a token's probability is that of its class times that of the word in its class.  Words
outside the shortlist are one class, inside which a word has its add-one share of the counts.  The
shortlist grows with the root of the corpus.

Training is truncated back-propagation through time, in numpy, by all workers: in each round every
part of the corpus trains the present network on whole texts of its own, and the networks are
averaged by tokens, in groups of FAN until one is left.  Every training text trains the network, to
its end: a hash of the ids deals the texts to ROUNDS equal rounds.  In a small corpus a round takes
texts of the next ones too, until it has some LEAST_TOKENS tokens or all.

Scoring: a worker advances many documents together, window by window, and carries each document's
state from window to window to its end, so scores are of complete documents.  The HEAD commonest
words, a fixed number, go to every worker with their counts.  The other words of a document are
kept with its row and meet their counts in a shuffle by word; none of them is common.

Nulls: a null text is an empty one, only the end token; rows with a null doc_id train and are
scored.  Without training texts all probabilities come from the untrained model.  Repeated rows
are scored each.  An empty table gives an empty result.
"""

from __future__ import annotations

import copy

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.durable import cut
from ..plans.remote import task
from .common import small

HEAD, SHORTLIST = 100_000, 1500
EMBED, HIDDEN, WINDOW, TOGETHER = 24, 32, 64, 1024
#: Tokens of a round at least, tokens a worker holds at a time; values of the hash that deals texts to rounds.
LEAST_TOKENS, AT_ONCE, ROUNDS, FAN, SPOTS = 240_000, 200_000, 3, 64, 1 << 30
#: Parallel streams, and how many of them if there are texts enough for 32 windows.
STREAMS, WIDEST, BPTT, RATE, SEED = 64, 256, 32, 0.02, 5
#: Rows whose classes are compared at a time; least tokens of a scoring window if texts are few; texts that are put in order of length.
BLOCK, SPAN, POOL = 2048, 1 << 15, 8192
#: Bytes of texts that a worker counts together.
FLUSH = 1 << 25
RARE, END, FIRST = 0, 1, 2  # symbols: every word outside the shortlist, the end, then the shortlist; classes begin alike


def held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string")) % 7 == 2, F.lit(False))


def split(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The words of all texts, with A-Z lowered, and how many each text has; by Arrow, without an object per word."""
    texts = texts.fill_null("")
    try:
        texts.validate(full=True)
    except pa.ArrowInvalid:  # not UTF-8
        texts = pa.array([raw.decode("utf-8", "replace") for raw in texts.cast(pa.binary()).to_pylist()], texts.type)
    found = pc.ascii_split_whitespace(pc.ascii_trim_whitespace(pc.ascii_lower(texts)))
    words, ends = found.flatten(), found.offsets.to_numpy()
    if (real := pc.binary_length(words).to_numpy() > 0).all():
        return words, np.diff(ends)
    return words.filter(pa.array(real)), np.diff(np.append(0, np.cumsum(real))[ends])  # a text without words gave an empty one


def places(words: pa.Array, among: pa.Array) -> np.ndarray:
    """Place of each word in a list of words, or -1."""
    return pc.index_in(words, value_set=among.cast(words.type)).fill_null(-1).to_numpy().astype(np.int64)


def counts_of(batches):
    """Worker: words and how often they occur, in parts."""
    held, size = [], 0

    def part():
        found = pa.chunked_array(held).value_counts()
        held.clear()
        return pa.RecordBatch.from_arrays([found.field("values").cast(pa.string()), found.field("counts")], ["word", "n"])

    for b in small(batches):
        words, _ = split(b.column(0))
        held.append(words)
        size += words.nbytes
        if size > FLUSH:
            yield part()
            size = 0
    if held:
        yield part()


class Gru:
    """Weights of the recurrent network and of the class-factored output."""

    def __init__(self, shortlist: int, counts: np.ndarray, rare: float, end: float, seed: int = SEED):
        r = np.random.default_rng(seed)
        n = FIRST + shortlist
        self.in_class = max(40, int(np.ceil(np.sqrt(shortlist))))
        self.classes = 2 + -(-shortlist // self.in_class)
        normal = lambda *s: (r.normal(0, 1, s) / np.sqrt(s[0])).astype(np.float32)
        self.emb = r.normal(0, 0.3, (n + 1, EMBED)).astype(np.float32)  # the last one begins a document
        self.wx, self.uh, self.b = normal(EMBED, 3 * HIDDEN), normal(HIDDEN, 3 * HIDDEN), np.zeros(3 * HIDDEN, np.float32)
        self.wc, self.wi = np.zeros((HIDDEN, self.classes), np.float32), np.zeros((self.classes, HIDDEN, self.in_class), np.float32)
        # biases are log counts of the corpus
        self.bi = np.full((self.classes, self.in_class), -1e4, np.float32)
        flat = self.bi[2:].reshape(-1)
        flat[:shortlist] = np.log(counts[:shortlist] + 0.5)
        mass = np.zeros(self.classes)
        mass[:2] = rare, end
        np.add.at(mass, 2 + np.arange(shortlist) // self.in_class, counts[:shortlist])
        self.bc = np.log(mass + 0.5).astype(np.float32)

    def learned(self) -> list[np.ndarray]:
        return [self.emb, self.wx, self.uh, self.b, self.wc, self.bc, self.wi, self.bi]

    def packed(self) -> np.ndarray:
        return np.concatenate([p.ravel() for p in self.learned()])

    def unpack(self, flat: np.ndarray) -> None:
        for p in self.learned():
            p[...] = flat[: p.size].reshape(p.shape)
            flat = flat[p.size :]

    def gates(self) -> np.ndarray:
        """What each symbol adds to the gates: one lookup per token."""
        return self.emb @ self.wx + self.b

    def cell(self) -> tuple[np.ndarray, ...]:
        """What `advance` multiplies by: update and reset gates, from the state and the symbol, then the new state's two parts.

        Gates are halved, as the logistic function of a is (1 + tanh(a / 2)) / 2.
        """
        two, by_symbol = 2 * HIDDEN, np.concatenate([self.wx, self.b[None]])
        gates = np.concatenate([self.uh[:, :two], by_symbol[:, :two]]) * self.uh.dtype.type(0.5)
        return tuple(np.ascontiguousarray(w.T) for w in (gates, self.uh[:, two:], by_symbol[:, two:]))

    def read(self) -> np.ndarray:
        """What `advance` takes of each symbol: its embedding and a one."""
        return np.concatenate([self.emb, np.ones((len(self.emb), 1), self.emb.dtype)], axis=1)

    def step(self, gx: np.ndarray, h: np.ndarray):
        """A step from rows of what symbols add to the gates: the plain form of `advance`."""
        u = h @ self.uh
        z, r = (1 / (1 + np.exp(-(gx[:, k : k + HIDDEN] + u[:, k : k + HIDDEN]))) for k in (0, HIDDEN))
        un = u[:, 2 * HIDDEN :]
        new = np.tanh(gx[:, 2 * HIDDEN :] + r * un)
        return new + z * (h - new), (z, r, un, new)

    def class_of(self, y: np.ndarray) -> np.ndarray:
        return np.where(y < FIRST, y, FIRST + (y - FIRST) // self.in_class)

    def log_probs(self, h: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Natural log probability of symbol y after state h, for rows of both."""
        c, order, h, at, edges, outer, inner = self.by_class(h, y)
        found = np.empty(len(y), h.dtype)
        for lo in range(0, len(y), BLOCK):
            own = slice(lo, lo + BLOCK)
            found[own] = log_share(scores(*outer, h[own]), c[own])
        for k, (lo, hi) in enumerate(zip(edges[:-1], edges[1:], strict=True), FIRST):
            if hi > lo:
                found[lo:hi] += log_share(scores(inner[0][k], inner[1][k], h[lo:hi]), at[lo:hi])
        out = np.empty_like(found)
        out[order] = found
        return out

    def output_gradient(self, h: np.ndarray, y: np.ndarray, grads: list[np.ndarray]) -> tuple[float, np.ndarray]:
        """Loss of the rows, and its gradient by h; adds to the gradients of the output weights. The symbol that begins a document is no target."""
        _, _, _, _, gwc, gbc, gwi, gbi = grads
        c, order, h, at, edges, outer, inner = self.by_class(h, y)
        gh, loss, real = np.empty((len(y), HIDDEN), h.dtype), 0.0, int(edges[-1])
        gh[real:] = 0

        def through(w, safe, x, target, gw, gb):
            p, rows = scores(w, safe, x), np.arange(len(target))
            own = p[target, rows]
            np.exp(p, out=p)
            total = p.sum(axis=0)
            p *= 1 / total
            p[target, rows] -= 1
            both = p @ x
            gw += both[:, :-1].T
            gb += both[:, -1]
            return float((np.log(total) - own).sum()), p.T @ w[:-1].T

        for lo in range(0, real, BLOCK):
            own = slice(lo, min(lo + BLOCK, real))
            more, gh[own] = through(*outer, h[own], c[own], gwc, gbc)
            loss += more
        for k, (lo, hi) in enumerate(zip(edges[:-1], edges[1:], strict=True), FIRST):
            if hi > lo:
                more, g = through(inner[0][k], inner[1][k], h[lo:hi], at[lo:hi], gwi[k], gbi[k])
                loss += more
                gh[lo:hi] += g
        out = np.empty_like(gh)
        out[order] = gh
        return loss, out

    def by_class(self, h: np.ndarray, y: np.ndarray):
        """Rows by class: classes, the order, states with a one, places in classes, where classes begin; outer and inner `bounded` weights."""
        c = self.class_of(y)
        c[y == len(self.emb) - 1] = self.classes  # comes last
        order = np.argsort(c.astype(np.uint16) if self.classes < 1 << 16 else c, kind="stable")  # short numbers are sorted by digits
        own = np.ones((len(y), HIDDEN + 1), h.dtype)
        np.take(h, order, axis=0, out=own[:, :-1], mode="clip")
        c, at = c[order], (y[order] - FIRST) % self.in_class
        top = max(1.0, float(h.max()), -float(h.min())) if h.size else 1.0
        return c, order, own, at, np.searchsorted(c, np.arange(FIRST, self.classes + 1)), bounded(self.wc, self.bc, top), bounded(self.wi, self.bi, top)


def bounded(w: np.ndarray, b: np.ndarray, top: float) -> tuple[np.ndarray, np.ndarray]:
    """Weights over biases, and whether all maxima of their scores lie within 60 of zero, if no state is beyond `top`.

    The same is taken from all biases of a softmax, the middle of where its maxima can be: shares stay.
    """
    reach = np.abs(w).sum(axis=-2) * top
    high, low = (b + reach).max(axis=-1), (b - reach).max(axis=-1)
    middle = ((high + low) / 2).astype(b.dtype)
    return np.concatenate([w, (b - middle[..., None])[..., None, :]], axis=-2), high - low < 120


def scores(w: np.ndarray, safe, h: np.ndarray) -> np.ndarray:
    """What a softmax takes, a column for each row of h; less its maximum, unless exponents are `safe`."""
    s = w.T @ h.T
    if not safe:
        s -= s.max(axis=0)
    return s


def log_share(s: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Natural log of the share of a target in the softmax of each column."""
    own = s[target, np.arange(len(target))]
    return own - np.log(np.exp(s, out=s).sum(axis=0))


def wide(n: int) -> int:
    """At least n columns: rows of an odd number of cache lines begin at aligned places that are not all one cache's."""
    return 16 * (-(-n // 16) | 1)


_scratch: dict[tuple, np.ndarray] = {}


def scratch(name: str, shape: tuple[int, ...], dtype) -> np.ndarray:
    """An array that begins at a cache line; the last one of this name, if it is large enough."""
    size = int(np.prod(shape)) * np.dtype(dtype).itemsize
    if (name not in _scratch) or len(_scratch[name]) < size + 64:
        _scratch[name] = np.empty(size + 64, np.uint8)
    first = -_scratch[name].ctypes.data % 64
    return _scratch[name][first : first + size].view(dtype).reshape(shape)


def advance(cell: tuple[np.ndarray, ...], x: np.ndarray, after: np.ndarray, kept: np.ndarray):
    """One step of many streams, a column each: x has the states, then what `read` gives; the next states go to `after`.

    Numbers of a gate lie together, so that all work is on whole arrays. `kept` takes both gates, the
    state's part of the new state, the new state and how far the old one is from it.
    """
    gates, by_state, by_symbol = cell
    h, zr, un, new, apart = x[:HIDDEN], kept[: 2 * HIDDEN], *(kept[k * HIDDEN : (k + 1) * HIDDEN] for k in (2, 3, 4))
    np.matmul(gates, x, out=zr)
    np.tanh(zr, out=zr)
    zr *= 0.5
    zr += 0.5
    np.matmul(by_state, h, out=un)
    np.matmul(by_symbol, x[HIDDEN:], out=new)
    np.multiply(zr[HIDDEN:], un, out=apart)
    new += apart
    np.tanh(new, out=new)
    np.subtract(h, new, out=apart)
    np.multiply(zr[:HIDDEN], apart, out=after)
    after += new


def window_gradient(net: Gru, xs: np.ndarray, ys: np.ndarray, h: np.ndarray):
    """Loss of a window of parallel streams (symbols xs, the next ones ys), its gradients by all that is learned, targets, and the state after it.

    A stream's state is reset where a text starts; what came before the window is taken as given.
    """
    start = len(net.emb) - 1
    own, long = xs.shape
    streams = wide(own)
    with_idle = lambda v: np.concatenate([v.T, np.full((long, streams - own), start)], axis=1)
    xs, ys = with_idle(xs), with_idle(ys)  # time first; idle streams have no targets
    cell, fresh, kind = net.cell(), xs == start, net.emb.dtype
    kept, x = scratch("kept", (long, 5 * HIDDEN, streams), kind), scratch("x", (long + 1, HIDDEN + EMBED + 1, streams), kind)
    x[:long, HIDDEN:] = net.read()[xs].transpose(0, 2, 1)
    x[0, :HIDDEN, :own], x[0, :HIDDEN, own:] = h.T, 0
    states = scratch("states", (long, streams, HIDDEN), kind)
    for k in range(long):
        if fresh[k].any():
            x[k, :HIDDEN] *= ~fresh[k]
        advance(cell, x[k], x[k + 1, :HIDDEN], kept[k])
        states[k] = x[k + 1, :HIDDEN].T
    grads = [np.zeros_like(p) for p in net.learned()]
    loss, g_out = net.output_gradient(states.reshape(-1, HIDDEN), ys.reshape(-1), grads)  # a text's end is not followed by a target
    gh_all = scratch("gh", (long, HIDDEN, streams), kind)
    gh_all[...] = g_out.reshape(states.shape).transpose(0, 2, 1)
    two, three = 2 * HIDDEN, 3 * HIDDEN
    back, down = np.concatenate([net.uh[:, two:], net.uh[:, :two]], axis=1), np.ascontiguousarray(net.wx.T)
    by_state, by_symbol = np.zeros((three, HIDDEN), kind), np.zeros((three, EMBED + 1), kind)
    g, left = scratch("g", (4 * HIDDEN, streams), kind), scratch("left", (HIDDEN, streams), kind)  # by the state's part of the new state, by the gates, by the symbol's part of the new state
    g_un, g_z, g_r, g_new = (g[k * HIDDEN : (k + 1) * HIDDEN] for k in range(4))
    g_emb, carry = scratch("emb", (long, streams, EMBED), kind), 0
    for k in range(long - 1, -1, -1):
        gh, (z, r, un, new, apart) = gh_all[k], (kept[k, j * HIDDEN : (j + 1) * HIDDEN] for j in range(5))
        gh += carry
        np.subtract(1, z, out=left)
        left *= gh
        np.multiply(left, apart, out=g_z)
        g_z *= z
        new *= new
        np.subtract(1, new, out=new)
        np.multiply(left, new, out=g_new)
        np.multiply(g_new, r, out=g_un)
        np.subtract(1, r, out=g_r)
        g_r *= un
        g_r *= g_un
        by_state += g[:three] @ x[k, :HIDDEN].T
        by_symbol += g[HIDDEN:] @ x[k, HIDDEN:].T
        np.matmul(g[HIDDEN:].T, down, out=g_emb[k])
        gh *= z
        gh += back @ g[:three]
        carry = gh
        if fresh[k].any():
            carry *= ~fresh[k]
    grads[1] += by_symbol[:, :-1].T
    grads[2][:, two:] += by_state[:HIDDEN].T
    grads[2][:, :two] += by_state[HIDDEN:].T
    grads[3] += by_symbol[:, -1]
    flat_x = xs.reshape(-1)
    order = np.argsort(flat_x.astype(np.uint16) if start < 1 << 16 else flat_x, kind="stable")
    symbols, first = np.unique(flat_x[order], return_index=True)
    grads[0][symbols] += np.add.reduceat(g_emb.reshape(-1, EMBED)[order], first, axis=0)
    return loss, grads, int((ys != start).sum()), np.ascontiguousarray(x[long, :HIDDEN, :own].T)


class Trainer:
    """Adaptive steps on one network; the moments go on from call to call."""

    def __init__(self, net: Gru, seed: int = SEED):
        self.net, self.random, self.steps = net, np.random.default_rng(seed), 0
        self.moments = [(np.zeros_like(p), np.zeros_like(p)) for p in net.learned()]

    def on(self, texts: list[np.ndarray]) -> None:
        """Truncated back-propagation: parallel streams of whole texts, the state carried from window to window."""
        start = len(self.net.emb) - 1
        flat = np.concatenate([np.concatenate([[start], texts[i]]) for i in self.random.permutation(len(texts))])
        streams = max(1, min(max(STREAMS, min(WIDEST, len(flat) // (32 * BPTT))), len(flat) // 4))
        long = -(-(len(flat) - 1) // streams)
        flat = np.concatenate([flat, np.full(streams * long + 1 - len(flat), start)])  # starts are no targets
        x, y = flat[: streams * long].reshape(streams, long), flat[1 : streams * long + 1].reshape(streams, long)
        h = np.zeros((streams, HIDDEN), np.float32)
        for at in range(0, long, BPTT):
            _, grads, n, h = window_gradient(self.net, x[:, at : at + BPTT], y[:, at : at + BPTT], h)
            self.steps += 1
            for p, g, (m1, m2) in zip(self.net.learned(), grads, self.moments, strict=True):
                g /= max(1, n)
                np.clip(g, -0.5, 0.5, out=g)
                m1 += 0.1 * (g - m1)
                m2 += 0.005 * (g * g - m2)
                p -= (RATE * (m1 / (1 - 0.9**self.steps)) / (np.sqrt(m2 / (1 - 0.995**self.steps)) + 1e-7)).astype(np.float32)


def train(net: Gru, texts: list[np.ndarray], epochs: int = ROUNDS, seed: int = SEED) -> Gru:
    """The same on texts in memory."""
    if texts:
        trainer = Trainer(net, seed)
        for _ in range(epochs):
            trainer.on(texts)
    return net


def with_ends(symbols: np.ndarray, own: np.ndarray) -> list[np.ndarray]:
    """The symbols of texts, as many as `own` has of each, as an array for each text, its last the end."""
    stop = np.cumsum(own + 1)
    flat, word = np.full(stop[-1] if len(stop) else 0, END, symbols.dtype), np.ones(stop[-1] if len(stop) else 0, bool)
    word[stop - 1] = False
    flat[word] = symbols
    return [flat[a:b] for a, b in zip((stop - own - 1).tolist(), stop.tolist(), strict=True)]


NETWORK = "part long, tokens long, weights binary"


def trained_on(batches, sent):
    """Worker: the network after the texts of one part of the corpus, as a row of NETWORK; no row without texts."""
    from pyspark import TaskContext

    net, words = sent.value
    shortlist = pa.array(words, pa.string())
    context = TaskContext.get()
    part = context.partitionId() if context else 0
    net = copy.deepcopy(net)
    trainer, held, n, total = Trainer(net, SEED + part % 1000), [], 0, 0
    for b in small(batches):
        found, own = split(b.column(0))
        at = places(found, shortlist)
        for y in with_ends(np.where(at < 0, RARE, at + FIRST), own):
            held.append(y)
            n += len(y)
            if n >= AT_ONCE:
                trainer.on(held)
                held, n, total = [], 0, total + n
    if held:
        trainer.on(held)
        total += n
    if total:
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([total], pa.int64()), pa.array([net.packed().astype("<f8").tobytes()], pa.binary())], ["part", "tokens", "weights"])


def averaged(pdf):
    """Worker: up to FAN networks as one, by their tokens."""
    import pandas as pd

    pdf = pdf.sort_values("part")
    n = pdf["tokens"].to_numpy(np.float64)
    mean = sum(np.frombuffer(w, "<f8") * (k / n.sum()) for w, k in zip(pdf["weights"], n, strict=True))
    return pd.DataFrame({"part": [int(pdf["part"].iloc[0])], "tokens": [int(n.sum())], "weights": [mean.tobytes()]})


def round_of(net: Gru, words: list[str], texts: DataFrame) -> Gru:
    """One round: every part of the texts trains, then the networks are averaged, FAN at a time."""
    sent = texts.sparkSession.sparkContext.broadcast((net, words))
    made, width, parts = texts.mapInArrow(task("typedcom.llm.lm:trained_on", sent), NETWORK), FAN, texts.rdd.getNumPartitions()
    while True:  # by shuffles: a network is a single row, for which a file of a table costs a process or more
        made = made.groupBy(F.floor(F.col("part") / width)).applyInPandas(task("typedcom.llm.lm:averaged"), NETWORK)
        if width >= parts:
            break
        width *= FAN
    left = made.toPandas()  # one row, or none without texts
    if len(left):
        net.unpack(np.frombuffer(averaged(left)["weights"][0], "<f8"))
    sent.unpersist()
    return net


def log_likelihoods(net: Gru, texts: list[np.ndarray]) -> np.ndarray:
    """Natural log probability of each array of symbols, its last being the end."""
    out, cell, read, start = np.zeros(len(texts)), net.cell(), net.read(), len(net.emb) - 1
    order = sorted(range(len(texts)), key=lambda i: -len(texts[i]))
    for at in range(0, len(order), TOGETHER):
        own = order[at : at + TOGETHER]
        size = np.array([len(texts[i]) for i in own])
        flat, first = np.concatenate([texts[i] for i in own]), np.cumsum(size) - size
        h, last, t = np.zeros((HIDDEN, len(own)), np.float32), np.full(len(own), start), 0
        while t < size[0]:
            live = int((size > t).sum())  # the longest come first
            long = min(max(WINDOW, SPAN // live), size[0] - t)
            place = first[:live, None] + t + np.arange(long)
            y = flat[np.minimum(place, len(flat) - 1)].T  # time first; what follows a text's end is not read below
            x = np.full((long, wide(live)), start)
            x[0, :live], x[1:, :live] = last[:live], y[:-1]
            states = np.empty((long, live, HIDDEN), np.float32)
            now, after, kept = (scratch(name, (k, x.shape[1]), np.float32) for name, k in (("now", HIDDEN + EMBED + 1), ("after", HIDDEN), ("kept", 5 * HIDDEN)))
            after[:, :live], after[:, live:] = h[:, :live], 0
            for k in range(long):
                now[:HIDDEN], now[HIDDEN:] = after, read[x[k]].T
                advance(cell, now, after, kept)
                states[k] = after[:, :live].T
            h, last = after.copy(), y[-1]
            real = (np.arange(long)[:, None] + t) < size[None, :live]
            score = np.zeros(real.shape)
            score[real] = net.log_probs(states[real], y[real])
            out[own[:live]] += score.sum(axis=0)
            t += long
    return out


PART = "row long, doc_id long, n_tokens long, n_known long, n_once long, n_twice long, log_counts double, n_rare long, rare_counts double, model double, rest array<string>"
_head: dict[str, tuple] = {}


def head_of(path: str, words: list[str], counts: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    if path not in _head:
        _head.clear()
        _head[path] = (pa.array(words, pa.string()), np.append(counts, 0))
    return _head[path]


def parts_of(batches, model):
    """Worker: PART of each row; rest are its words outside the head, repeats included."""
    from pyspark import TaskContext

    net, words, counts, key, ends = model.value
    head, count = head_of(key, words, counts)
    logs, short = np.log10(count + 1.0), len(net.emb) - 1 - FIRST
    context = TaskContext.get()
    row = (context.partitionId() if context else 0) << 33
    held, texts, tokens = [], [], 0

    def scored():
        found = pa.array(log_likelihoods(net, texts) / np.log(10))
        at = 0
        for cols in held:
            yield pa.RecordBatch.from_arrays([*cols[:-1], found.slice(at, len(cols[0])), cols[-1]], [x.split()[0] for x in PART.split(", ")])
            at += len(cols[0])
        held.clear()
        texts.clear()

    for b in small(batches, 2 * TOGETHER):
        found, own = split(b.column(1))
        i = places(found, head)
        stop = np.append(0, np.cumsum(own))
        sums = lambda v: np.diff(np.append(0, np.cumsum(v, dtype=np.int64))[stop])  # noqa: E731, B023
        doc, log, times, outside = np.repeat(np.arange(len(own)), own), logs[i], count[i], i >= short  # words outside the head: the last place, a count of 0
        rest = sums(i < 0)
        ints = lambda v: pa.array(v, pa.int64())
        held.append([
            ints(np.arange(row, row + len(own))), b.column(0), ints(own + 1), ints(own - rest + int(ends > 0)), ints(sums(times == 1)), ints(sums(times == 2)),
            pa.array(np.bincount(doc, log, len(own)) + np.log10(ends + 1.0)), ints(sums(outside) + rest), pa.array(np.bincount(doc[outside], log[outside], len(own))),
            pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(rest)), pa.int32()), found.filter(pa.array(i < 0)).cast(pa.string())),
        ])
        texts += with_ends(np.where((i >= 0) & ~outside, i + FIRST, RARE).astype(np.int32), own)
        row, tokens = row + len(own), tokens + len(found)
        if len(texts) >= POOL or tokens >= AT_ONCE * 32:
            yield from scored()
            tokens = 0
    yield from scored()


def fit(docs: DataFrame):
    """Counts of all training words, then the model: (counts table, the head's words and counts, network, totals)."""
    learn = docs.where(~held_out(F.col("doc_id")))
    texts = learn.select("text")
    # a worker's parts seldom share a word, so words are moved before they are summed: no task holds a second table of them
    parts = texts.mapInArrow(task("typedcom.llm.lm:counts_of"), "word string, n long").repartition("word")
    counts = cut(parts.groupBy("word").agg(F.sum("n").alias("n")), "counts")
    total = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("v")).first()
    ends = learn.count()
    # the head: all words above the least count that leaves at most HEAD of them, from a histogram of a few thousand classes
    level = F.floor(F.log(F.col("n").cast("double")) * 64)
    classes = sorted(((r["c"], r["m"]) for r in counts.groupBy(level.alias("c")).agg(F.count(F.lit(1)).alias("m")).collect()), reverse=True)
    least, held = None, 0
    for c, m in classes:
        if (held := held + m) > HEAD:
            break
        least = c
    head = counts.where(level >= (1 << 40 if least is None else least)).toPandas().sort_values(["n", "word"], ascending=[False, True])
    words, n = head["word"].tolist(), head["n"].to_numpy(np.int64)
    short = int(min(max(SHORTLIST, int(np.sqrt(total["n"]) / 6)), (n > 1).sum()))
    rare_n, rare_v = int(total["n"] - n[:short].sum()), int(total["v"] - short)
    net = Gru(short, n.astype(float), rare_n, ends)
    if ends:
        least = -(-LEAST_TOKENS * SPOTS // (total["n"] + ends))
        spot = F.pmod(F.xxhash64("doc_id", F.lit(SEED)), F.lit(SPOTS))
        for k in range(ROUNDS):  # rounds follow each other, from the start again where one passes the whole
            low = k * SPOTS // ROUNDS
            high = max((k + 1) * SPOTS // ROUNDS, low + min(least, SPOTS))
            own = learn.where(((spot >= low) & (spot < high)) | (spot < high - SPOTS))
            net = round_of(net, words[:short], own.select("text"))
    return counts, words, n, net, {"n": int(total["n"]) + ends, "v": int(total["v"]) + (ends > 0), "rare_n": rare_n, "rare_v": rare_v, "ends": ends}


def score(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, and n_once, n_twice: its words that the training texts have once, twice."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    counts, words, n, net, t = fit(docs)
    model = spark.sparkContext.broadcast((net, words, n, counts._typedcom_path, t["ends"]))  # at most HEAD words and the network
    part = cut(docs.mapInArrow(task("typedcom.llm.lm:parts_of", model), PART), "scored")
    # words that no training text has need no row of the result: they add nothing
    tail = part.select("row", F.explode("rest").alias("word")).join(counts, "word").groupBy("row")
    tail = tail.agg(F.count(F.lit(1)).alias("known"), *[F.count_if(F.col("n") == v).alias(c) for v, c in ((1, "once"), (2, "twice"))], F.sum(F.log10(F.col("n") + 1.0)).alias("logs"))
    out = part.select("row", "doc_id", "n_tokens", "n_known", "n_once", "n_twice", "log_counts", "n_rare", "rare_counts", "model").join(tail, "row", "left")
    logs = F.coalesce("logs", F.lit(0.0))
    every, rare = float(np.log10(t["n"] + t["v"] + 1.0)), float(np.log10(t["rare_n"] + t["rare_v"] + 1.0))
    return out.select(
        "doc_id",
        held_out(F.col("doc_id")).alias("held_out"),
        "n_tokens",
        (F.col("n_known") + F.coalesce("known", F.lit(0))).alias("n_known"),
        F.lit(t["n"]).cast("long").alias("train_tokens"),
        (F.col("log_counts") + logs - F.col("n_tokens") * every).alias("base_score"),
        (F.col("model") + F.col("rare_counts") + logs - F.col("n_rare") * rare).alias("score"),
        *[(F.col(f"n_{c}") + F.coalesce(c, F.lit(0))).alias(f"n_{c}") for c in ("once", "twice")],
    )
