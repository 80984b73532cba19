"""Quality rules: fixed limits, then robust multivariate outliers by minimum covariance determinant.

Each text gives a vector of transformed statistics.  For every language and source (or language, or
all, where a group has too few texts for a covariance) the centre and covariance of its most
concentrated texts are found by concentration steps: distances under the present estimate, the
distance below which the wanted share of the group lies, then the mean and covariance of those texts.
Three starts, none of which a minority of odd texts can move far: medians with quartile distances,
the covariance of squashed standardised statistics, and that of directions from the median.  From
each the steps go on until no determinant falls by more than SETTLED of itself; the start that ends
with the least determinant is a group's estimate, reweighted once.  Every step covers all texts, as
grouped sums over the table of vectors, so no group is gathered in one place; only the parameters, a
row per group and start, are written between steps, and sent to all workers while they are few.
Texts far from their group's centre in Mahalanobis distance are rejected; the statistics of short
texts scatter more, so their distances count for less.

Nulls: a null text has no words and fails the fixed limits; null languages and sources are groups of
their own.  Repeated rows count each.  Ties at the limit of a concentration step are all inside.  An
empty table gives an empty result.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.durable import cut
from ..plans.remote import task
from .common import small

DIM, SHARE, LEAST_GROUP = 6, 0.75, 120
#: A step that lowers a determinant by less than this share ends its start; groups that are sent to all workers at most.
SETTLED, SENT = 0.02, 10_000
#: Rejected beyond this quantile of the distance; texts of SHORT words count half.
BEYOND, SHORT = 1 - 1e-9, 60
#: A statistic that is the same in most texts still varies by this much.
FLOOR = np.array([0.03, 0.05, 0.12, 0.05, 0.05, 0.02])
SYMBOLS = (b"#", b"*", b"$", b"%", b"&", b"|", b"<", b">")
STATS = "doc_id long, lang string, source string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, z array<double>"


def repeat_words(w: list[bytes]) -> int:
    """Words that lie in a three-word window which occurs twice or more."""
    n = len(w) - 2
    if n < 2:
        return 0
    seen: dict = {}
    again = set()
    for t in zip(w, w[1:], w[2:], strict=False):
        if t in seen:
            again.add(t)
        else:
            seen[t] = True
    if not again:
        return 0
    at = np.fromiter((t in again for t in zip(w, w[1:], w[2:], strict=False)), bool, n)
    mark = np.zeros(n + 2, bool)
    for k in range(3):
        mark[k : k + n] |= at
    return int(mark.sum())


def statistics(raw: bytes) -> tuple[int, int, int, int, int, bool, list[float]]:
    w = raw.split()
    n = len(w)
    joined = b"".join(w)
    plain = joined.decode("utf-8", "replace")
    chars = len(plain)
    symbols = sum(raw.count(s) for s in SYMBOLS)
    lines = [x for x in raw.split(b"\n") if x.split()] if b"\n" in raw else []
    dup = len(lines) - len(set(lines))
    rep = repeat_words(w)
    failed = n < 50 or 100 * rep > 50 * n
    upper = len(_UPPER.findall(plain))
    marks = len(joined.translate(None, _ALNUM)) if n else 0
    m = max(n, 1)
    z = [math.log((chars + 1) / m), math.sqrt(symbols / m), math.sqrt(rep / m), math.sqrt(upper / max(chars, 1)), math.sqrt(marks / m), math.log(len(set(w)) + 1) / math.log(m + 2)]
    return n, chars, symbols, dup, rep, failed, z


_UPPER = re.compile("[A-ZÀ-ÖØ-Þ]")
_ALNUM = bytes(b for b in range(256) if b >= 128 or chr(b).isalnum())


def statistics_of(batches):
    """Worker: STATS of each row."""
    fields = [x.split(" ") for x in STATS.split(", ")]
    kinds = {"long": pa.int64(), "string": pa.string(), "boolean": pa.bool_(), "array<double>": pa.list_(pa.float64())}
    for b in small(batches):
        found = [statistics(x or b"") for x in b.column(3).cast(pa.binary()).to_pylist()]
        cols = list(zip(*found, strict=True)) if found else [[]] * 7
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), *[pa.array(c, kinds[t]) for c, (_, t) in zip(cols, fields[3:], strict=True)]], [f for f, _ in fields])


def chi2_below(x: float, d: int) -> float:
    """Distribution function of chi-squared with an even number d of degrees of freedom."""
    return 1 - math.exp(-x / 2) * sum((x / 2) ** i / math.factorial(i) for i in range(d // 2))


def chi2_quantile(p: float, d: int) -> float:
    low, high = 0.0, 500.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_below(mid, d) < p else (low, mid)
    return low


def consistency(share: float, d: int) -> float:
    """Factor by which the covariance of the nearest `share` of a normal sample falls short."""
    return share / chi2_below(chi2_quantile(share, d), d + 2)


def parameters_of(batches, factor: float):
    """Worker: centre, inverse covariance and log determinant of each group and start from its sums (columns g, start, n, s, ss)."""
    upper = np.triu_indices(DIM)
    for b in batches:
        mean, prec, det = [], [], []
        for n, s, ss in zip(*(b.column(i).to_pylist() for i in (2, 3, 4)), strict=True):
            mu = np.array(s) / n
            c = np.zeros((DIM, DIM))
            c[upper] = np.array(ss) / n
            c = np.triu(c) + np.triu(c, 1).T - np.outer(mu, mu)
            c = c * factor + np.diag(FLOOR**2)
            mean.append(mu.tolist())
            prec.append(np.linalg.inv(c).ravel().tolist())
            det.append(float(np.linalg.slogdet(c)[1]))
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(mean, pa.list_(pa.float64())), pa.array(prec, pa.list_(pa.float64())), pa.array(det, pa.float64())], ["g", "start", "mean", "prec", "det"])


def starts_of(batches):
    """Worker: the starts of each group from medians and scales (med, scale) and from sums over its n texts (squash, sign: of products of pairs)."""
    upper = np.triu_indices(DIM)
    for b in batches:
        out: list[list] = [[], [], [], []]
        for g, med, scale, n, squash, sign in zip(*(c.to_pylist() for c in b.columns), strict=True):
            for start, sums in enumerate((None, squash, sign)):
                c = np.eye(DIM)
                if sums is not None:
                    c[upper] = np.array(sums) / n
                    c = np.triu(c) + np.triu(c, 1).T
                    d = np.sqrt(np.maximum(np.diag(c), 1e-6))
                    c = c / np.outer(d, d)  # how the statistics go together; scales are the robust ones
                    np.fill_diagonal(c, 1.0)
                c = c * np.outer(scale, scale) + np.diag(FLOOR**2)
                for col, v in zip(out, (g, start, med, np.linalg.inv(c).ravel().tolist()), strict=True):
                    col.append(v)
        kinds = (pa.string(), pa.int32(), pa.list_(pa.float64()), pa.list_(pa.float64()))
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["g", "start", "mean", "prec"])


def _distance(z: str = "z", mean: str = "mean", prec: str = "prec"):
    x = [F.col(z)[i] - F.col(mean)[i] for i in range(DIM)]
    return sum((F.col(prec)[i * DIM + j] * x[i] * x[j] * (1 if i == j else 2) for i in range(DIM) for j in range(i, DIM)), F.lit(0.0))


PARAMS = "g string, start int, mean array<double>, prec array<double>"


def _sent(params: DataFrame) -> DataFrame:
    """Parameters go to all workers while their number allows it, so that no group's texts meet in one task."""
    return F.broadcast(params) if params.limit(SENT + 1).count() <= SENT else params


def _sums(part: DataFrame, *by: str) -> DataFrame:
    z = [F.col("z")[i] for i in range(DIM)]
    sums = part.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), *[F.sum(z[i]).alias(f"s{i}") for i in range(DIM)], *[F.sum(z[i] * z[j]).alias(f"s{i}_{j}") for i in range(DIM) for j in range(i, DIM)])
    return sums.select(*by, "n", F.array(*[f"s{i}" for i in range(DIM)]).alias("s"), F.array(*[f"s{i}_{j}" for i in range(DIM) for j in range(i, DIM)]).alias("ss"))


def _starts(stats: DataFrame) -> DataFrame:
    z = [F.col("z")[i] for i in range(DIM)]
    quart = stats.groupBy("g").agg(*[F.percentile_approx(z[i], [0.25, 0.5, 0.75], 1000).alias(f"q{i}") for i in range(DIM)])
    scale = [F.sqrt(F.pow((F.col(f"q{i}")[2] - F.col(f"q{i}")[0]) / 1.349, 2) + float(FLOOR[i] ** 2)) for i in range(DIM)]
    robust = cut(quart.select("g", F.array(*[F.col(f"q{i}")[1].cast("double") for i in range(DIM)]).alias("med"), F.array(*scale).alias("scale")), "mcd")
    d = stats.join(_sent(robust), "g").withColumn("u", F.array(*[(F.col("z")[i] - F.col("med")[i]) / F.col("scale")[i] for i in range(DIM)]))
    d = d.withColumn("norm", F.greatest(F.lit(1e-9), F.sqrt(sum((F.col("u")[i] * F.col("u")[i] for i in range(DIM)), F.lit(0.0)))))
    d = d.select("g", F.transform("u", F.tanh).alias("t"), F.transform("u", lambda x: x / F.col("norm")).alias("w"))
    pairs = [(i, j) for i in range(DIM) for j in range(i, DIM)]
    sums = d.groupBy("g").agg(F.count(F.lit(1)).alias("n"), *[F.sum(F.col(c)[i] * F.col(c)[j]).alias(f"{c}{i}_{j}") for c in "tw" for i, j in pairs])
    sums = sums.select("g", "n", *[F.array(*[f"{c}{i}_{j}" for i, j in pairs]).alias(c) for c in "tw"])
    return robust.join(sums, "g").select("g", "med", "scale", "n", "t", "w").mapInArrow(task("typedcom.llm.quality:starts_of"), PARAMS)


def fit(stats: DataFrame, share: float = SHARE) -> DataFrame:
    """Parameters (g, mean, prec) of each group of the table (g, z)."""
    now, best = cut(_starts(stats).withColumn("det", F.lit(None).cast("double")), "mcd"), None
    while now.take(1):  # ends: every step that goes on lowers a determinant, which has a floor
        d = stats.join(_sent(now), "g").select("g", "start", "z", _distance().alias("d2"))
        limit = cut(d.groupBy("g", "start").agg(F.percentile_approx("d2", share, 2000).alias("limit")), "limit")
        sums = _sums(d.join(_sent(limit), ["g", "start"]).where("d2 <= limit"), "g", "start")
        new = sums.mapInArrow(task("typedcom.llm.quality:parameters_of", consistency(share, DIM)), PARAMS + ", det double")
        old = now.select("g", "start", F.col("det").alias("before"), F.col("mean").alias("mean0"), F.col("prec").alias("prec0"))
        step = cut(new.join(old, ["g", "start"]), "step")
        lower = F.col("before").isNull() | (F.col("det") < F.col("before") + math.log1p(-SETTLED))
        pick = lambda c: F.when(F.col("before").isNull() | (F.col("det") <= F.col("before")), F.col(c)).otherwise(F.col(f"{c}0"))
        ended = step.where(~lower).select("g", "start", pick("mean").alias("mean"), pick("prec").alias("prec"), F.least("det", "before").alias("det"))
        best = ended if best is None else best.unionByName(ended)
        now = cut(step.where(lower).select("g", "start", "mean", "prec", "det"), "mcd")
    if best is None:
        return now.select("g", "mean", "prec")
    best = cut(best.groupBy("g").agg(F.min_by(F.struct("mean", "prec"), F.struct("det", "start")).alias("p")).select("g", F.lit(0).alias("start"), "p.mean", "p.prec"), "best")
    # reweighted: all that a normal group would hold
    near = stats.join(_sent(best), "g").select("g", "start", "z", _distance().alias("d2")).where(F.col("d2") <= chi2_quantile(0.975, DIM))
    return cut(_sums(near, "g", "start").mapInArrow(task("typedcom.llm.quality:parameters_of", consistency(0.975, DIM)), PARAMS + ", det double").select("g", "mean", "prec"), "mcd")


def judge(docs: DataFrame, least_group: int = LEAST_GROUP, beyond: float = BEYOND) -> DataFrame:
    """One row per document: doc_id, the statistics, base_failed, kept and distance (squared; null where the fixed limits fail)."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.col("text").cast("string").alias("text"))
    s = cut(d.mapInArrow(task("typedcom.llm.quality:statistics_of"), STATS), "stats")
    pair, lang = F.to_json(F.struct("lang", "source")), F.to_json(F.struct("lang"))
    good = s.where(~F.col("base_failed")).select("z", pair.alias("pair"), lang.alias("one"))
    per = good.groupBy("pair", "one").agg(F.count(F.lit(1)).alias("n"))
    ones = per.groupBy("one").agg(F.sum("n").alias("m"))
    group = F.when(F.col("n") >= least_group, F.col("pair")).when(F.col("m") >= least_group, F.col("one")).otherwise("all")
    named = cut(per.join(ones, "one").select("pair", group.alias("g")), "groups")
    # a group's parameters come from all its texts, those of its larger sources included
    tagged = good.join(_sent(named.withColumnRenamed("g", "own")), "pair")
    needed = cut(named.select("g").distinct(), "needed")
    members = tagged.select("z", F.explode(F.array_distinct(F.array("own", "one", F.lit("all")))).alias("g")).join(_sent(needed), "g", "left_semi")
    params = fit(cut(members, "members"))
    verdict = s.withColumn("pair", pair).join(_sent(named.join(params, "g")), "pair", "left")
    n = F.col("n_words").cast("double")
    distance = F.when(~F.col("base_failed"), _distance() * n / (n + SHORT))
    out = verdict.withColumn("distance", distance)
    kept = ~F.col("base_failed") & F.coalesce(F.col("distance") <= chi2_quantile(beyond, DIM), F.lit(True))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "distance")
