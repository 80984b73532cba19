"""Near duplicates by SimHash, joined by the generalised pigeonhole principle.

Fingerprints are made in workers, one pass over the texts; all that follows works on distinct
64-bit numbers.

Correlated bits are put together into `parts` groups, so that a group's value says little more than
one of its bits and the other groups stay selective.  Two fingerprints at most `radius` bits apart
must, for any thresholds t that sum to radius - parts + 1, differ by at most t[i] in some group i
(a threshold of -1 leaves the group out).  Each fingerprint has its own thresholds: a dynamic
programme over the groups picks those with the fewest expected candidates, from the number of
fingerprints that share its value in each group.  It then asks the groups' indexes for all values
within its thresholds and verifies what they hold.

Index entries of more than `most` fingerprints are not read.  A fingerprint that asks for one joins
the rest by another exact way instead: it is listed under itself and under the 64 numbers one bit
away, so that two of them at most two bits apart share a listing, and a listing has at most 65
fingerprints.  Hence no number of copies leads to a quadratic number of rows, and no link is lost:
a pair is found by the probes of either side, or both sides are in the listings.

Nulls: a null text is an empty one, with fingerprint zero.  Repeated rows share a fingerprint and
are linked.  An empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..plans.durable import cut, drop
from ..plans.remote import task
from .common import small

WORDS, RADIUS, PARTS, MOST, SEED = 3, 2, 3, 64, 42


def hashes(w: list[bytes], words: int, seed: int):
    """XXH64 of the shingles of a list of words, repeats included, as arrays of at most 65,536; fewer words are one shingle."""
    from xxhash import xxh64_intdigest

    n = max(1, len(w) - words + 1)
    for at in range(0, n, 65536):
        part = w[at : at + 65536 + words - 1]
        found = (xxh64_intdigest(b" ".join(x), seed) for x in (zip(*(part[k:] for k in range(words)), strict=False) if len(w) > words else [w]))
        yield np.fromiter(found, np.uint64, min(65536, n - at))


def majority(parts) -> int:
    """The bits set in more than half of the hashes, as an unsigned 64-bit number."""
    ones, n = np.zeros(64, np.int64), 0
    for h in parts:
        ones += np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        n += len(h)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprint(raw: bytes, words: int = WORDS, seed: int = SEED) -> int:
    """Majority of the bits of XXH64 over the word shingles of one text, as an unsigned 64-bit number."""
    w = raw.lower().split()
    return majority(hashes(w, words, seed)) if w else 0


def fingerprints_of(batches, words: int, seed: int):
    """Worker: doc_id and fingerprint of each row."""
    for b in small(batches):
        found = np.array([fingerprint(x or b"", words, seed) for x in b.column(1).cast(pa.binary()).to_pylist()], np.uint64)
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found.view(np.int64))], ["doc_id", "fp"])


def bit_counts(batches, families: int):
    """Worker: for each family, how often each pair of bits is set together, and how many fingerprints there are."""
    both, n = np.zeros((families, 64, 64)), np.zeros(families)
    for b in batches:
        k, fp = (c.to_numpy(zero_copy_only=False) for c in b.columns)
        bits = np.unpackbits(fp.astype("<i8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
        for f in range(families):
            own = bits[k == f]
            for at in range(0, len(own), 65536):
                both[f] += own[at : at + 65536].T @ own[at : at + 65536]
            n[f] += len(own)
    yield pa.RecordBatch.from_pydict({"both": [both.ravel().tolist()], "n": [n.tolist()]}, schema=pa.schema([("both", pa.list_(pa.float64())), ("n", pa.list_(pa.float64()))]))


def group_bits(both: np.ndarray, n: int, parts: int = PARTS) -> list[list[int]]:
    """Bits in `parts` groups of nearly equal width; each group takes, one by one, the free bit that correlates most with it."""
    p = both.diagonal() / max(n, 1)
    sd = np.sqrt(np.maximum(p * (1 - p), 1e-9))
    corr = np.abs(both / max(n, 1) - np.outer(p, p)) / np.outer(sd, sd)
    np.fill_diagonal(corr, 0)
    free, groups = set(range(64)), []
    for k in range(parts):
        width = 64 // parts + (k < 64 % parts)
        group = [max(sorted(free), key=lambda b: corr[b, sorted(free)].sum())]
        free.remove(group[0])
        while len(group) < width:
            best = max(sorted(free), key=lambda b: corr[b, group].sum())
            group.append(best)
            free.remove(best)
        groups.append(sorted(group))
    return groups


def _mask(bits: list[int]) -> int:
    return int(np.array([sum(1 << b for b in bits)], np.uint64).view(np.int64)[0])


def _flips(bits: list[int], radius: int) -> list[int]:
    """Numbers that flip up to `radius` of the bits."""
    out = [0]
    if radius >= 1:
        out += [1 << b for b in bits]
    if radius >= 2:
        out += [1 << a | 1 << b for i, a in enumerate(bits) for b in bits[:i]]
    return [int(np.array([x], np.uint64).view(np.int64)[0]) for x in out]


def allocate(counts: np.ndarray, groups: list[list[int]], n: int, radius: int = RADIUS) -> np.ndarray:
    """Thresholds of each fingerprint (rows of counts: how many share its value in each group).

    The expected number of candidates and probes at threshold t is that count plus, for values that
    differ, the mean number of fingerprints per value.  The programme runs over groups and the sum
    of thresholds so far.
    """
    m, parts = counts.shape
    levels, total = range(-1, radius + 1), radius - parts + 1
    best = {0: (np.zeros(m), np.zeros((m, 0), np.int8))}
    for i, bits in enumerate(groups):
        w, nxt = len(bits), {}
        mean = n / 2.0 ** min(w, 60)
        for so_far, (cost, chosen) in best.items():
            for t in levels:
                ball = [0, 1, 1 + w, 1 + w + w * (w - 1) // 2][t + 1] if t < 3 else None
                here = cost + (0 if t < 0 else counts[:, i] + (ball - 1) * mean + ball)
                way = np.column_stack([chosen, np.full(m, t, np.int8)])
                if so_far + t in nxt:
                    old_cost, old = nxt[so_far + t]
                    better = here < old_cost
                    nxt[so_far + t] = (np.where(better, here, old_cost), np.where(better[:, None], way, old))
                else:
                    nxt[so_far + t] = (here, way)
        best = nxt
    return best[total][1]


def probes_of(batches, groups: list[list[list[int]]], n: list[float], radius: int):
    """Worker: the index entries (part, value) that each fingerprint asks for."""
    for b in batches:
        k, fp = (b.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
        counts = np.column_stack([b.column(2 + i).to_numpy(zero_copy_only=False) for i in range(len(groups[0]))]).astype(float)
        for f, parts in enumerate(groups):
            if not len(own := np.flatnonzero(k == f)):
                continue
            t = allocate(counts[own], parts, n[f], radius)
            for i, bits in enumerate(parts):
                for level in range(radius + 1):
                    asking, flips = fp[own[t[:, i] == level]], np.array(_flips(bits, level), np.int64)
                    for at in range(0, len(asking), 16384):
                        x = asking[at : at + 16384]
                        m = len(x) * len(flips)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(m, f, np.int32)), pa.array(np.repeat(x, len(flips))), pa.array(np.full(m, i, np.int32)), pa.array(((x & np.int64(_mask(bits)))[:, None] ^ flips[None, :]).ravel())], ["k", "fp", "part", "value"])


def near_pairs(fps: DataFrame, families: int = 1, parts: int = PARTS, radius: int = RADIUS, most: int = MOST) -> DataFrame:
    """Pairs (k, src, dst) that connect all fingerprints of a family (rows k, fp, distinct) at most `radius` <= 2 bits apart."""
    if not 0 <= radius <= 2:
        raise ValueError("listings one bit away join fingerprints up to two bits apart")
    seen = fps.select("k", "fp").mapInArrow(task("typedcom.llm.simhash:bit_counts", families), "both array<double>, n array<double>").collect()  # one row of fixed size per task
    n = sum((np.array(r["n"]) for r in seen), np.zeros(families))
    both = sum((np.array(r["both"]) for r in seen), np.zeros(families * 4096)).reshape(families, 64, 64)
    groups = [group_bits(both[f], n[f], parts) for f in range(families)]
    masks = [F.element_at(F.array(*[F.lit(_mask(g[i])) for g in groups]), F.col("k") + 1) for i in range(parts)]
    values = F.explode(F.array(*[F.struct(F.lit(i).alias("part"), F.col("fp").bitwiseAND(m).alias("value")) for i, m in enumerate(masks)])).alias("x")
    entry = ["k", "part", "value"]
    index = fps.select("k", "fp", values).select("k", "fp", "x.part", "x.value")
    size = index.groupBy(*entry).agg(F.count(F.lit(1)).alias("n"))
    # how many share each of a fingerprint's values: 1 unless its entry is crowded
    own = index.join(size.where("n > 1"), entry).groupBy("k", "fp").agg(*[F.max(F.when(F.col("part") == i, F.col("n"))).alias(f"c{i}") for i in range(parts)])
    counted = fps.select("k", "fp").join(own, ["k", "fp"], "left").select("k", "fp", *[F.coalesce(f"c{i}", F.lit(1)).alias(f"c{i}") for i in range(parts)])
    probes = counted.mapInArrow(task("typedcom.llm.simhash:probes_of", groups, n.tolist(), radius), "k int, fp long, part int, value long")
    small = index.join(size.where(F.col("n") <= most), entry).groupBy(*entry).agg(F.collect_list("fp").alias("held"))
    entries = small.unionByName(size.where(F.col("n") > most).select(*entry, F.lit(None).cast("array<long>").alias("held")))
    near = F.filter("held", lambda y: (y != F.col("fp")) & (F.bit_count(y.bitwiseXOR(F.col("fp"))) <= radius))
    hits = cut(probes.join(entries, entry).select("k", "fp", near.alias("near"), F.col("held").isNull().alias("full")).where("full or size(near) > 0"), "hits")
    found = hits.where("not full").select("k", F.col("fp").alias("src"), F.explode("near").alias("dst"))
    rest = hits.where("full").select("k", "fp").distinct()
    one = F.array(F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit(x)) for x in _flips(list(range(64)), 1)[1:]])
    listed = rest.select("k", "fp", F.explode(one).alias("value")).groupBy("k", "value").agg(F.min("fp").alias("low"), F.collect_list("fp").alias("all")).where("size(all) > 1")
    listed = listed.select("k", F.col("low").alias("src"), F.explode("all").alias("dst")).where("src <> dst").where(F.bit_count(F.col("src").bitwiseXOR(F.col("dst"))) <= radius)
    return found.unionByName(listed)


def near_duplicates(docs: DataFrame, words: int = WORDS, seed: int = SEED, parts: int = PARTS, radius: int = RADIUS, most: int = MOST) -> DataFrame:
    """One row per document: doc_id, fp (signed), component_id (least doc_id reachable by links of at most `radius` bits)."""
    made = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(task("typedcom.llm.simhash:fingerprints_of", words, seed), "doc_id long, fp long")
    made = cut(made, "fingerprints")
    fps = cut(made.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct")
    # links between fingerprints become links between the first documents that have them
    pairs = near_pairs(fps.select(F.lit(0).alias("k"), "fp"), 1, parts, radius, most)
    first = fps.where("first is not null")
    links = pairs.join(first.select(F.col("fp").alias("src"), F.col("first").alias("a")), "src").join(first.select(F.col("fp").alias("dst"), F.col("first").alias("b")), "dst").select("a", "b")
    joined = components(links, "a", "b")
    least = fps.join(joined, fps["first"] == joined["id"], "left").select("fp", F.coalesce("component_id", "first").alias("component_id"))
    return made.join(least, "fp", "left").select("doc_id", "fp", "component_id")


def tokens(w: list[bytes], words: int, seed: int) -> np.ndarray:
    """The different shingles of a list of words, as sorted 64-bit hashes."""
    return np.unique(np.concatenate(list(hashes(w, words, seed))))


def words_of(raw: bytes | None) -> list[bytes]:
    return (raw or b"").lower().split()


def tokens_of(batches, words: int, seed: int):
    """Worker: one row per different shingle of each row."""
    for b in small(batches, 64):
        found = [tokens(words_of(x), words, seed) for x in b.column(0).cast(pa.binary()).to_pylist()]
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view(np.int64))], ["token"])


def common_tokens(docs: DataFrame, words: int, seed: int, sample: int = 5000, most: int = 100_000) -> tuple[bytes, bytes]:
    """Shingles that a sample of the documents (a fiftieth, `sample` at least) holds three times or more, sorted, and how often.

    They only tell which shingles to put last: any list gives the same links.
    """
    n = docs.count()
    part = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(n)) < max(sample, n // 50)) if n > sample else docs
    seen = part.select("text").mapInArrow(task("typedcom.llm.simhash:tokens_of", words, seed), "token long").groupBy("token").count().where("count >= 3")
    rows = seen.orderBy(F.desc("count"), "token").limit(most).toPandas()
    token, count = rows["token"].to_numpy(np.int64).view(np.uint64), rows["count"].to_numpy(np.int64)
    at = np.argsort(token)
    return token[at].tobytes(), count[at].tobytes()


def prefix(t: np.ndarray, least: float, common: np.ndarray, count: np.ndarray) -> np.ndarray:
    """The first n - ceil(least * n) + 1 shingles in one order for all texts, common ones last.

    Two sets of which one holds fewer than that many shingles that the other lacks share one of these.
    """
    if len(common):
        at = np.minimum(np.searchsorted(common, t), len(common) - 1)
        t = t[np.lexsort((t, np.where(common[at] == t, count[at], 0)))]
    return t[: len(t) - math.ceil(least * len(t) - 1e-9) + 1]


def sketches_of(batches, words: int, least: float, keep: int, seed: int, common: bytes, count: bytes):
    """Worker: per document a hash of its words, its fingerprint, the number of its shingles, its prefix of them, and the `keep` least of their hashes."""
    from xxhash import xxh3_128_hexdigest

    common, count = np.frombuffer(common, np.uint64), np.frombuffer(count, np.int64)
    for b in small(batches, 128):
        same, fp, n, first, low = [], [], [], [], []
        for raw in b.column(1).cast(pa.binary()):
            w = words_of(raw.as_py())
            h = list(hashes(w, words, seed))
            t = np.unique(np.concatenate(h))
            same.append(xxh3_128_hexdigest(b" ".join(w)))
            fp.append(majority(h) if w else 0)
            n.append(len(t))
            first.append(prefix(t, least, common, count).view(np.int64))
            low.append(np.unique((t >> np.uint64(32)).astype("<u4"))[:keep].tobytes())
        yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), pa.array(same, pa.string()), pa.array(np.array(fp, np.uint64).view(np.int64)), pa.array(n, pa.int32()), pa.array(first, pa.list_(pa.int64())), pa.array(low, pa.binary())], ["doc_id", "same", "fp", "n", "first", "low"])


def possible(n, p, m, q, least: float) -> np.ndarray:
    """Whether sets of n and m shingles that share those at places p and q, and none before, can be similar enough."""
    return np.minimum(n - p, m - q) >= least / (1 + least) * (n.astype(float) + m) - 1e-6


def meeting(batches, least: float, most: int):
    """Worker: rows (token, id, n, at) sorted by token and id become the pairs (a, b) that can be similar enough.

    Up to `most` texts with a shingle are all paired; of more, each with the first, and their rows
    come back (a the id, b null), for the pairs that this leaves unlinked.
    """
    held = None
    for b in batches:
        rows = [b.column(k).to_numpy(zero_copy_only=False) for k in range(4)]
        if held is not None:
            rows = [np.concatenate([x, y]) for x, y in zip(held, rows, strict=True)]
        if not len(rows[0]):
            continue
        last = np.searchsorted(rows[0], rows[0][-1])  # the last token may go on in the next batch
        held = [x[last:] for x in rows]
        yield from _met([x[:last] for x in rows], least, most)
    if held is not None:
        yield from _met(held, least, most)


def _met(rows: list[np.ndarray], least: float, most: int):
    token, doc, n, at = rows
    if not len(token):
        return
    start = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
    size = np.diff(np.r_[start, len(token)])
    for k in np.unique(size[size > 1]):
        x, y = np.triu_indices(k, 1) if k <= most else (np.zeros(k - 1, np.int64), np.arange(1, k))
        own = start[size == k]
        step = max(1, 200_000 // len(x))
        for i in range(0, len(own), step):
            a, b = ((own[i : i + step, None] + z[None, :]).ravel() for z in (x, y))
            ok = possible(n[a], at[a], n[b], at[b], least)
            none = pa.nulls(int(ok.sum()), pa.int64())
            yield pa.RecordBatch.from_arrays([none, pa.array(doc[a[ok]]), pa.array(doc[b[ok]]), none.cast(pa.int32()), none.cast(pa.int32())], ["token", "a", "b", "n", "at"])
        if k > most:
            i = (own[:, None] + np.arange(k)[None, :]).ravel()
            yield pa.RecordBatch.from_arrays([pa.array(token[i]), pa.array(doc[i]), pa.nulls(len(i), pa.int64()), pa.array(n[i]), pa.array(at[i])], ["token", "a", "b", "n", "at"])


def across(pdf, least: float):
    """Worker: of the texts of one shingle in two blocks (x, y), or in one, the pairs in different components that can be similar enough."""
    import pandas as pd

    x, y = pdf["x"].iloc[0], pdf["y"].iloc[0]
    left, right = pdf[pdf["block"] == x], pdf[pdf["block"] == y]
    out, (m, q, other, ids) = [], (right[c].to_numpy() for c in ("n", "at", "comp", "a"))
    for n, p, comp, i in zip(*(left[c].to_numpy() for c in ("n", "at", "comp", "a")), strict=True):
        ok = possible(n, p, m, q, least) & (comp != other) & ((ids > i) | (x != y))
        out.append(np.column_stack([np.minimum(ids[ok], i), np.maximum(ids[ok], i)]))
    return pd.DataFrame(np.concatenate(out), columns=["a", "b"])


def crossing(crowded: DataFrame, joined: DataFrame, least: float, block: int = 512) -> DataFrame:
    """Pairs (a, b) of texts that share a crowded shingle and are not in one component; `block` texts at most meet as many in a task."""
    own = cut(crowded.join(joined.withColumnRenamed("id", "a"), "a", "left").select("token", "a", "n", "at", F.coalesce("component_id", "a").alias("comp")), "crowded")
    open_ = own.groupBy("token").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"), F.min("comp").alias("low"), F.max("comp").alias("high")).where("low <> high").select("token", "blocks")
    rows = own.join(open_, "token").withColumn("block", F.pmod(F.xxhash64("a"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("x", F.least("block", "with")).withColumn("y", F.greatest("block", "with"))
    return rows.select("token", "a", "n", "at", "comp", "block", "x", "y").groupBy("token", "x", "y").applyInPandas(task("typedcom.llm.simhash:across", least), "a long, b long").distinct()


def similar(batches, keep: int, least: float, doubt: float):
    """Worker: the pairs (a, b) whose Jaccard similarity, as their least hashes tell, may be at least `least`, and whether that is sure."""
    for b in small(batches, 2048):
        p, q = (b.column(i).to_pylist() for i in (2, 3))
        ok, sure = [], []
        for x, y in zip(p, q, strict=True):
            x, y = np.frombuffer(x, "<u4"), np.frombuffer(y, "<u4")
            both, union = np.intersect1d(x, y, True), np.union1d(x, y)
            whole = len(x) < keep and len(y) < keep
            if not whole:  # the least of the union are among the least of each
                union = union[:keep]
                both = both[both <= union[-1]]
            share = len(both) / len(union)
            ok.append(share >= (least if whole else least - doubt))
            sure.append(whole or share >= least + doubt)
        ok = pa.array(ok, pa.bool_())
        yield pa.RecordBatch.from_arrays([b.column(0).filter(ok), b.column(1).filter(ok), pa.array(sure, pa.bool_()).filter(ok)], ["a", "b", "sure"])


def exactly_similar(batches, words: int, least: float):
    """Worker: the pairs (a, b) whose texts have at least that Jaccard similarity, over 64-bit hashes of all their shingles."""
    for b in small(batches, 64):
        p, q = (b.column(i).cast(pa.binary()) for i in (2, 3))
        ok = []
        for x, y in zip(p, q, strict=True):
            s, t = (tokens(words_of(z.as_py()), words, SEED) for z in (x, y))
            both = len(np.intersect1d(s, t, True))
            ok.append(both >= least * (len(s) + len(t) - both))
        yield b.select([0, 1]).filter(pa.array(ok, pa.bool_()))


#: Ids that are sent to all workers at most, so that texts need not be moved to meet them: 16 bytes each.
SENT = 2_000_000


def _ids(ids: DataFrame) -> DataFrame:
    """A table of ids, to be sent to all workers while their number allows it; else both sides of a join are moved."""
    return F.broadcast(ids) if ids.limit(SENT + 1).count() <= SENT else ids


def _alike(docs: DataFrame, texts: DataFrame, asked: DataFrame, words: int, least: float, keep: int, doubt: float) -> DataFrame:
    """Those of the pairs (a, b) whose texts have at least that similarity."""
    ends = cut(asked.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "ends")
    low = texts.select("id", "low").join(_ids(ends), "id", "left_semi")
    both = asked.join(low.select(F.col("id").alias("a"), F.col("low").alias("x")), "a").join(low.select(F.col("id").alias("b"), F.col("low").alias("y")), "b").select("a", "b", "x", "y")
    judged = cut(both.mapInArrow(task("typedcom.llm.simhash:similar", keep, least, doubt), "a long, b long, sure boolean"), "judged")
    open_ = judged.where("not sure").select("a", "b")
    ids = cut(open_.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "ids")
    held = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text")).join(_ids(ids), "id", "left_semi")
    held = cut(held, "texts")
    pairs = open_.join(held.select(F.col("id").alias("a"), F.col("text").alias("s")), "a").join(held.select(F.col("id").alias("b"), F.col("text").alias("t")), "b").select("a", "b", "s", "t")
    links = cut(judged.where("sure").select("a", "b").unionByName(pairs.mapInArrow(task("typedcom.llm.simhash:exactly_similar", words, least), "a long, b long")), "links")
    drop(held)
    return links


def by_fingerprint(texts: DataFrame, most: int) -> DataFrame:
    """Pairs (a, b) of texts (rows id, fp) that their fingerprints propose: each with the first of its fingerprint, and the first ones of fingerprints at most RADIUS bits apart."""
    firsts = cut(texts.groupBy("fp").agg(F.min("id").alias("first"), F.count(F.lit(1)).alias("texts")), "distinct")
    same = texts.select("id", "fp").join(_ids(firsts.where("texts > 1").select("fp", "first")), "fp").where("id <> first").select(F.col("first").alias("a"), F.col("id").alias("b"))
    near = near_pairs(firsts.select(F.lit(0).alias("k"), "fp"), most=most)
    near = near.join(firsts.select(F.col("fp").alias("src"), F.col("first").alias("x")), "src").join(firsts.select(F.col("fp").alias("dst"), F.col("first").alias("y")), "dst")
    return same.unionByName(near.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())


def apart(pairs: DataFrame, joined: DataFrame) -> DataFrame:
    """The pairs (a, b) that are not in one component."""
    joined = _ids(joined)
    for end in ("a", "b"):
        pairs = pairs.join(joined.select(F.col("id").alias(end), F.col("component_id").alias(f"of_{end}")), end, "left")
    return pairs.where(F.coalesce("of_a", "a") != F.coalesce("of_b", "b")).select("a", "b")


def similar_documents(docs: DataFrame, words: int = 5, least: float = 0.8, keep: int = 128, doubt: float = 0.16, seed: int = SEED, most: int = MOST) -> DataFrame:
    """One row per document: doc_id, component_id, where links join texts of Jaccard similarity `least` over shingles of `words` words.

    First come the texts whose SimHash fingerprints over the same shingles are at most RADIUS bits
    apart.  What fingerprints miss is found by a prefix join, whose candidates are complete whatever
    the edit: texts so similar share a shingle among the first n - ceil(least * n) + 1 of each, in
    any order that is the same for all texts.  Here common shingles come last, so that few texts
    meet at one.  Pairs that fingerprints have put in one component are not tried again.  Where more
    than `most` meet, each is first compared with one of them, then with all that are still in
    another component: a link that neither text has with the first is found too.  Candidates of
    either kind are verified on the least hashes of the shingles, which is exact for texts of fewer
    than `keep` different ones; where these leave doubt, on the texts.
    """
    common, count = common_tokens(docs.select("doc_id", F.col("text").cast("string").alias("text")), words, seed)
    made = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(task("typedcom.llm.simhash:sketches_of", words, least, keep, seed, common, count), "doc_id long, same string, fp long, n int, first array<long>, low binary")
    made = cut(made, "sketches")
    texts = cut(made.groupBy("same").agg(F.min("doc_id").alias("id"), F.min("fp").alias("fp"), F.min("n").alias("n"), F.min("first").alias("first"), F.min("low").alias("low")).where("id is not null"), "texts")
    links = _alike(docs, texts, cut(by_fingerprint(texts, most), "asked"), words, least, keep, doubt)
    joined = components(links, "a", "b")
    index = texts.select("id", "n", F.posexplode("first").alias("at", "token")).select("token", "id", "n", "at").repartition("token").sortWithinPartitions("token", "id")
    met = cut(index.mapInArrow(task("typedcom.llm.simhash:meeting", least, most), "token long, a long, b long, n int, at int"), "met")
    links = links.unionByName(_alike(docs, texts, cut(apart(met.where("b is not null").select("a", "b"), joined).distinct(), "asked"), words, least, keep, doubt))
    joined = components(links, "a", "b")
    crowded = met.where("b is null").select("token", "a", "n", "at")
    if crowded.take(1):  # links inside a component change nothing; all that may join two are tried
        links = links.unionByName(_alike(docs, texts, cut(crossing(crowded, joined, least), "asked"), words, least, keep, doubt))
        joined = components(links, "a", "b")
    least_id = texts.join(joined, "id", "left").select("same", F.coalesce("component_id", "id").alias("component_id"))
    return made.join(least_id, "same", "left").select("doc_id", "component_id")


def representatives(docs: DataFrame) -> DataFrame:
    """The documents of least doc_id of each group of similar_documents; rows without a doc_id stay.

    Of rows that repeat a doc_id and a text one stays; different texts under one doc_id are one
    document and stay or go together.
    """
    group = similar_documents(docs)
    first = cut(group.where(F.col("doc_id") == F.col("component_id")).groupBy("doc_id").agg(F.count(F.lit(1)).alias("rows")), "first")
    known, own = docs.where(F.col("doc_id").isNotNull()), docs["doc_id"].cast("long")
    several = first.where("rows > 1").select("doc_id")
    out = known.join(_ids(first.select("doc_id")), own == first["doc_id"], "left_semi")
    if several.take(1):
        again = known.join(_ids(several), own == several["doc_id"], "left_semi").dropDuplicates(["doc_id", "text"])
        single = first.where("rows = 1").select("doc_id")
        out = known.join(_ids(single), own == single["doc_id"], "left_semi").unionByName(again)
    return out.unionByName(docs.where(F.col("doc_id").isNull()))


def digest(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
