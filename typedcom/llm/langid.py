"""Language identification by a byte convolutional network.

Bytes are folded into a few dozen symbols (letters without case, each byte of other scripts by its
low bits, one for digits, one for white space, one for the rest).  A text is cut into windows of a
fixed length; filters of several widths slide over a window, each filter's maximum over the window
is kept, and a softmax over these maxima gives the window's language.  A text's prediction is the
mean over all its windows, weighted by their length, so whole texts count.

As symbols are few, what a filter answers to two neighbouring symbols is a table of symbols^2 rows,
and convolution is one table lookup per pair instead of a product per byte.

Training is in numpy on the driver, on windows of at most `sample` labelled texts, an equal share
of each language, chosen by hash: a bounded sample for a classifier.

A null text, or one without a letter, is `und` with score 0.  With no labelled text everything is
`und`.  An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.remote import task
from .common import small

WINDOW, WIDTHS, FILTERS, SAMPLE, EPOCHS, SEED = 256, (2, 3, 4), 16, 3000, 4, 11
UNKNOWN = "und"
_LETTER = regex.compile(r"\p{L}")


def _symbols() -> np.ndarray:
    """Symbol of each byte: 0 pads, 1 white space, 2 digits, 3 other marks, letters from 4, other bytes from 30 by their low six bits."""
    t = np.full(256, 3, np.uint8)
    t[[9, 10, 11, 12, 13, 32]] = 1
    t[48:58] = 2
    t[65:91] = t[97:123] = np.arange(4, 30)
    t[128:] = 30 + np.arange(128) % 64 % 34  # two bytes share a symbol here and there
    return t


SYMBOL, N_SYMBOLS = _symbols(), 64


def windows_of(raw: bytes, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """Symbols in rows of `window`, padded, and the length of each row."""
    s = SYMBOL[np.frombuffer(raw, np.uint8)]
    n = max(1, -(-len(s) // window))
    out = np.zeros(n * window, np.uint8)
    out[: len(s)] = s
    size = np.full(n, window)
    size[-1] = len(s) - (n - 1) * window
    return out.reshape(n, window), size


class Net:
    """Weights: for each width a table (width, symbols, filters) and a bias, then the softmax layer."""

    def __init__(self, langs: list[str], seed: int = SEED):
        r = np.random.default_rng(seed)
        self.langs = langs
        self.conv = [r.normal(0, 0.3, (w, N_SYMBOLS, FILTERS)).astype(np.float32) for w in WIDTHS]
        for c in self.conv:
            c[:, 0] = 0
        self.out = np.zeros((len(WIDTHS) * FILTERS + 1, len(langs)), np.float32)
        self.pairs = None

    def parts(self) -> list:
        return [*self.conv, self.out]

    def freeze(self) -> "Net":
        """Answers to pairs of symbols, for lookups: by width, a table for every two positions, and one for a last odd one."""
        self.pairs = [[(c[k][:, None] + c[k + 1][None, :]).reshape(-1, FILTERS) if k + 1 < len(c) else c[k] for k in range(0, len(c), 2)] for c in self.conv]
        return self

    def pooled(self, x: np.ndarray) -> np.ndarray:
        """Maxima of all filters over each row of symbols."""
        n, m = x.shape
        two = x[:, :-1].astype(np.int32) * N_SYMBOLS + x[:, 1:]
        out = []
        for w, tables in zip(WIDTHS, self.pairs, strict=True):
            span, total = m - w + 1, None
            for k, t in zip(range(0, w, 2), tables, strict=True):
                got = t.take(two[:, k : k + span] if k + 1 < w else x[:, k : k + span], axis=0)
                total = got if total is None else np.add(total, got, out=total)
            out.append(np.maximum(total.max(axis=1), 0))
        return np.concatenate(out, axis=1)

    def logits(self, pooled: np.ndarray) -> np.ndarray:
        return pooled @ self.out[:-1] + self.out[-1]


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def train(x: np.ndarray, y: np.ndarray, langs: list[str], epochs: int = EPOCHS, seed: int = SEED, batch: int = 64) -> Net:
    """Adam on the cross entropy of windows x with language numbers y."""
    net, r, step = Net(langs, seed), np.random.default_rng(seed), 0
    moments = [(np.zeros_like(p), np.zeros_like(p)) for p in net.parts()]
    for _ in range(epochs):
        order = r.permutation(len(x))
        for at in range(0, len(x), batch):
            own = order[at : at + batch]
            b, n = x[own], len(own)
            net.freeze()
            pool, where = [], []
            for w, tables in zip(WIDTHS, net.pairs, strict=True):
                span = b.shape[1] - w + 1
                two = b[:, :-1].astype(np.int32) * N_SYMBOLS + b[:, 1:]
                total = sum(t.take(two[:, k : k + span] if k + 1 < w else b[:, k : k + span], axis=0) for k, t in zip(range(0, w, 2), tables, strict=True))
                best = total.argmax(axis=1)
                where.append(best)
                pool.append(np.take_along_axis(total, best[:, None, :], 1)[:, 0])
            raw = np.concatenate(pool, axis=1)
            h = np.maximum(raw, 0)
            p = softmax(net.logits(h))
            p[np.arange(n), y[own]] -= 1
            p /= n
            g_out = np.vstack([h.T @ p, p.sum(axis=0)[None]])
            g_h = (p @ net.out[:-1].T) * (raw > 0)
            grads = []
            for i, w in enumerate(WIDTHS):
                g, own_h = np.zeros_like(net.conv[i]), g_h[:, i * FILTERS : (i + 1) * FILTERS]
                for k in range(w):
                    s = np.take_along_axis(b, where[i] + k, 1)
                    np.add.at(g[k], (s, np.broadcast_to(np.arange(FILTERS), s.shape)), own_h)
                g[:, 0] = 0
                grads.append(g)
            step += 1
            for q, g, (m1, m2) in zip(net.parts(), [*grads, g_out], moments, strict=True):
                m1 += 0.1 * (g - m1)
                m2 += 0.01 * (g * g - m2)
                q -= (0.01 * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return net.freeze()


def predict(net: Net, raws: list[bytes], rows: int = 512) -> np.ndarray:
    """Probabilities per text, over all its windows."""
    n = len(net.langs)
    total, weight = np.zeros((len(raws), n)), np.zeros(len(raws))
    held, sizes, of, count = [], [], [], 0

    def flush() -> None:
        nonlocal held, sizes, of, count
        if count:
            x, size, text = np.concatenate(held), np.concatenate(sizes), np.concatenate(of)
            for k in range(0, len(x), rows):
                p = np.log(softmax(net.logits(net.pooled(x[k : k + rows]))) + 1e-6)
                np.add.at(total, text[k : k + rows], p * size[k : k + rows, None])
            np.add.at(weight, text, size)
            held, sizes, of, count = [], [], [], 0

    for i, raw in enumerate(raws):
        x, size = windows_of(raw)
        held.append(x)
        sizes.append(size)
        of.append(np.full(len(x), i))
        count += len(x)
        if count >= rows:
            flush()
    flush()
    return softmax(total / np.maximum(weight, 1)[:, None])


def has_letter(text: str) -> bool:
    return _LETTER.search(text) is not None


def predictions_of(batches, net: Net | None):
    """Worker: doc_id, lang_pred and score of each row."""
    for b in small(batches):
        texts = b.column(1).to_pylist()
        lang, score = [UNKNOWN] * len(texts), np.zeros(len(texts))
        own = [i for i, t in enumerate(texts) if t and net is not None and has_letter(t)]
        if own:
            p = predict(net, [texts[i].encode() for i in own])
            best = p.argmax(axis=1)
            score[own] = p[np.arange(len(own)), best]
            for i, k in zip(own, best, strict=True):
                lang[i] = net.langs[k]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(lang, pa.string()), pa.array(score)], ["doc_id", "lang_pred", "score"])


def held_out(doc_id) -> object:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, sample: int = SAMPLE, window: int = WINDOW) -> Net | None:
    """A network trained on at most `sample` labelled texts that are not held out, three windows of each."""
    d = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")) & F.col("doc_id").isNotNull())
    counts = {r["lang"]: r["n"] for r in d.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n")).limit(sample).collect()}
    counts = {k: v for k, v in counts.items() if k != UNKNOWN}
    if not counts:
        return None
    each = max(1, sample // len(counts))
    keep = F.element_at(F.create_map(*[x for k, v in counts.items() for x in (F.lit(k), F.lit(min(1.0, each / v)))]), F.col("lang"))
    spot = F.pmod(F.xxhash64("doc_id", F.lit(SEED)), F.lit(1 << 30)) / float(1 << 30)
    part = [F.substring("text", 1, 2 * window), F.substring(F.col("text"), (F.length("text") / 2).cast("int") + 1, F.lit(window)), F.substring(F.col("text"), F.greatest(F.lit(1), F.length("text") - window), F.lit(window))]
    rows = d.where(F.col("lang").isin(list(counts))).where(spot < keep).select("doc_id", "lang", F.concat_ws(" ", *part).alias("text")).limit(3 * sample).collect()
    langs = sorted(counts)
    xs, ys = [], []
    for r in sorted(rows, key=lambda r: (r["doc_id"], r["lang"], r["text"])):
        x, size = windows_of(r["text"].encode(), window)
        x = x[size >= min(64, size.max())]
        xs.append(x)
        ys.append(np.full(len(x), langs.index(r["lang"])))
        # short texts are also seen short
        cut = x[:1].copy()
        cut[:, 24 + r["doc_id"] % 40 :] = 0
        xs.append(cut)
        ys.append(ys[-1][:1])
    return train(np.concatenate(xs), np.concatenate(ys), langs)


def identify(docs: DataFrame, net: Net | None = None) -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    net = net or fit(docs)
    out = docs.select("doc_id", "text").mapInArrow(task("typedcom.llm.langid:predictions_of", net), "doc_id long, lang_pred string, score double")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def kept_in(batches, column: int, net: Net | None, least: float):
    """Worker: the rows whose language is known with a score of at least `least`."""
    for b in small(batches):
        texts = b.column(column).to_pylist()
        own = [i for i, t in enumerate(texts) if t and net is not None and has_letter(t)]
        ok = np.zeros(len(texts), bool)
        if own:
            ok[own] = predict(net, [texts[i].encode() for i in own]).max(axis=1) >= least
        yield b.filter(pa.array(ok))


def keep_known(docs: DataFrame, least: float = 0.5) -> DataFrame:
    """The documents whose language the network knows; null texts, texts without letters and doubtful ones go."""
    return docs.mapInArrow(task("typedcom.llm.langid:kept_in", docs.columns.index("text"), fit(docs), least), docs.schema)
