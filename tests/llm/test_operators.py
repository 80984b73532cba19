"""Each operator against a plain version, on small tables with nulls, empty and long texts, ties, repeats and clashing columns."""

import hashlib
import math
import random
import re
import time
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pytest

from typedcom.llm import chat, embeddings, langid, licenses, lm, mixing, packing, pii, quality, queries, simhash
from typedcom.plans import durable

DOCS = "doc_id long, text string, lang string, source string, n_chars long, n long, size long, key long, fp long, bucket string"


def words(n: int, seed: int) -> str:
    r = random.Random(seed)
    return " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(2, 7))) for _ in range(n))


@pytest.fixture(scope="module")
def docs(spark):
    a = words(120, 1)
    rows = [
        (0, a, "en", "s1"),
        (1, a, "en", "s1"),
        (2, a.replace(" ", "\n", 3) + " tail", "en", None),
        (3, None, "fr", "s2"),
        (4, "", None, "s2"),
        (5, " \t\n", "fr", "s2"),
        (6, "Mail bob@mail.example.org or +1 (456) 555-2186, card 4111 1111 1111 1111, ip 10.2.3.4.", "en", "s3"),
        (7, "12345 --- 678", "de", "s3"),
        (8, words(6000, 2), "de", "s1"),
        (8, words(6000, 2), "de", "s1"),
        (None, words(60, 3), None, None),
        (10, "Löwe ÄÖÜ 🙂 <|endoftext|> Released under the MIT License. all RIGHTS reserved", "de", "s4"),
    ] + [(100 + i, words(80, 50 + i), "en" if i % 2 else "de", f"s{i % 3}") for i in range(20)]
    return spark.createDataFrame([(*r, 0, 1, 2, 3, 4, "x") for r in rows], DOCS)


@pytest.fixture(scope="module")
def texts(docs):
    return [(r["doc_id"], r["text"] or "") for r in docs.collect()]


def test_pii_base_is_the_literal_patterns():
    mail, ip, card, phone = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), re.compile(r"[0-9]([\x20-]?[0-9])+"), re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

    def literal(t):
        out = [(*m.span(), 0) for m in mail.finditer(t)] + [(*m.span(), 1) for m in ip.finditer(t) if all(int(p) <= 255 for p in m.group().split("."))]
        for k, p, low, high in ((2, card, 14, 19), (3, phone, 10, 15)):
            for m in p.finditer(t):
                d = re.sub("[^0-9]", "", m.group())
                if low <= len(d) <= high and (k == 3 or pii.luhn(d)):
                    out.append((*m.span(), k))
        return sorted(out, key=lambda s: (s[0], s[2]))

    r = random.Random(3)
    for _ in range(8000):
        t = "".join(r.choice("01 25.@a-+()9%é\n") for _ in range(r.randint(0, 60)))
        assert literal(t) == pii.base_spans(t), t


def test_pii_field_is_accurate_on_unseen_sentences():
    w, move = pii.trained()
    right = n = 0
    for text, ws, gold in pii.made_sentences(150, 99):
        right += {g for g in gold if g[2]} == set(pii.decode(pii.segments(text, ws), w, move))
        n += 1
    assert right >= 0.95 * n


def test_pii_decode_is_the_best_segmentation():
    r = np.random.default_rng(0)
    w, move = r.normal(size=(pii.N_FEATURES, pii.N_LABELS)), r.normal(size=(pii.N_LABELS, pii.N_LABELS))
    text = "call +1 234 a@b.de 7"
    spans = [m.span() for m in re.finditer(r"\S+", text)]
    seg = list(pii.segments(text, spans))

    def all_of(j):
        if j == 0:
            return [[]]
        return [[*s, (j - n, j, y)] for n in range(1, min(pii.LONGEST, j) + 1) for y in range(pii.N_LABELS) if y or n == 1 for s in all_of(j - n)]

    def score(s):
        return sum(w[seg[j - 1][j - i - 1], y].sum() for i, j, y in s) + sum(move[a[2], b[2]] for a, b in zip(s, s[1:], strict=False))

    best = max(all_of(len(spans)), key=score)
    assert pii.decode(seg, w, move) == [x for x in best if x[2]]
    z = np.logaddexp.reduce([score(s) for s in all_of(len(spans))])
    assert abs(pii.gradient(seg, best, w, move)[0] - (score(best) - z)) < 1e-8


def test_field_neighbourhoods():
    """Neighbourhoods of possible spans against the whole text decoded at once."""
    w, move = pii.trained()

    def whole(text):
        own, out = [m.span() for m in re.finditer(r"\S+", text)], []
        for i, j, y in pii.decode(pii.segments(text, own), w, move):
            s, e = pii.trimmed(text, own[i][0], own[j - 1][1])
            if e > s and pii.passes(y - 1, text[s:e]):
                out.append((s, e, y - 1))
        return out

    r = random.Random(5)
    plain = lambda k: " ".join(words(1, r.random()) for _ in range(k))
    for k in range(30):
        for tail in ("john [at] example [dot] com", "token = 0123456789abcdef0123456789abcdef01234567", "alice at example.com", "call 212 555 0187"):
            text = f"{plain(12)} room 7 {plain(k)} {tail} {plain(12)}"
            assert pii.field_spans(text, w, move) == whole(text), text
    text = f"{plain(12)} room 7 {plain(7)} john [at] example [dot] com {plain(12)}"
    assert [text[s:e] for s, e, _ in pii.field_spans(text, w, move)] == ["john [at] example [dot] com"]
    for s in ("a at b.c", "a at  b dot c", "A AT b (dot) c", "a  at b.c.d", "a@b.c", "a(at)b [dot] c", "\u0661.\u0662.\u0663.\u0664"):
        assert any(pii.passes(y, s) for y in range(5)) and pii._TRIGGER.search(s), s


def test_pii_time_follows_the_length():
    """Long words and dense places: seconds each, and a span beside them is found."""
    w, move = pii.trained()
    tail = " mail bob [at] example [dot] com now"
    for text in ("a1b2" * 500_000, "1" + "." * 2_000_000, "7" * 2_000_000, "1" + " " * 2_000_000, "@" * 2_000_000, "+1(" * 500_000, "a@" + "b." * 500_000, "12.5, " * 20_000):
        began = time.perf_counter()
        spans = pii.find(text + tail, w, move)[1]
        assert "bob [at] example [dot] com" in [(text + tail)[s:e] for s, e, _ in spans] and time.perf_counter() - began < 20


def test_pii_empty_table_and_odd_columns(spark, docs):
    assert pii.detect(docs.limit(0)).count() == 0 and pii.redact(docs.limit(0)).columns == docs.columns and pii.redact(docs.limit(0)).count() == 0
    odd = spark.createDataFrame([(1, "a@b.de", "x", 2, 3), (1, "a@b.de", "x", 2, 3), (None, None, None, None, None)], "doc_id long, text string, spans string, n_email long, n_spans long")
    assert sorted((r["doc_id"] or 0, r["n_email"], r["n_spans"], r["spans"]) for r in pii.detect(odd).collect()) == [(0, 0, 0, ""), (1, 1, 1, "email:0:6"), (1, 1, 1, "email:0:6")]
    assert sorted((r["text"] or "", r["spans"] or "") for r in pii.redact(odd).collect()) == [("", ""), ("[EMAIL]", "x"), ("[EMAIL]", "x")]


def test_pii_rows(docs, texts):
    got = sorted(map(tuple, pii.detect(docs).select("doc_id", "n_email", "n_ip", "n_card", "n_phone").collect()), key=str)
    want = sorted(((i, *[sum(y == k for _, _, y in pii.base_spans(t)) for k in range(4)]) for i, t in texts), key=str)
    assert got == want
    red = {r["doc_id"]: r["text"] for r in pii.redact(docs).collect()}
    assert red[6] == "Mail [EMAIL] or [PHONE], card [CARD], ip [IP]." and red[3] is None and red[4] == ""
    assert pii.redact(docs).columns == docs.columns


def test_simhash(docs, texts):
    from xxhash import xxh64_intdigest

    def plain(t):
        w = re.findall("[^ \t\n\x0b\f\r]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t))
        sh = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
        h = [xxh64_intdigest(x.encode(), 42) for x in sh]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0

    fp = {i: plain(t) for i, t in texts}
    got = {r["doc_id"]: r for r in simhash.digest(docs).collect()}
    ids = [i for i in fp if i is not None]
    low = {i: i for i in ids}
    while True:
        new = {a: min([low[a], *(low[b] for b in ids if (fp[a] ^ fp[b]).bit_count() <= 2)]) for a in ids}
        if new == low:
            break
        low = new
    for i in ids:
        assert int(got[i]["fingerprint"], 16) == fp[i] and got[i]["component_id"] == low[i]
    assert simhash.digest(docs.limit(0)).count() == 0


@pytest.mark.parametrize("most", [1, 64])
def test_simhash_pairs_connect_like_brute_force(spark, most):
    """most=1 sends every shared entry through the listings."""
    r = random.Random(5)
    base = [r.getrandbits(64) for _ in range(30)]
    fps = set(base)
    for b in base[:6]:
        for _ in range(25):
            x = b
            for _ in range(r.randint(1, 3)):
                x ^= 1 << r.randrange(64)
            fps.add(x)
    fps = sorted(fps)
    signed = [int(np.array([x], np.uint64).view(np.int64)[0]) for x in fps]
    pairs = simhash.near_pairs(spark.createDataFrame([(0, x) for x in signed], "k int, fp long"), most=most).collect()

    def classes(links):
        root = {x: x for x in signed}

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in links:
            root[find(a)] = find(b)
        return {frozenset(y for y in signed if find(y) == find(x)) for x in signed}

    want = [(a, b) for a, x in zip(signed, fps, strict=True) for b, y in zip(signed, fps, strict=True) if a < b and (x ^ y).bit_count() <= 2]
    assert all(((p["src"] ^ p["dst"]) & (1 << 64) - 1).bit_count() <= 2 for p in pairs)
    assert classes([(p["src"], p["dst"]) for p in pairs]) == classes(want)


def test_similar_documents(spark):
    base = words(300, 9).split()
    rows = [(0, " ".join(base))]
    for i in range(1, 6):
        w = list(base)
        w[i * 7] = "changed"
        rows.append((i, " ".join(w)))
    rows += [(10 + i, words(300, 500 + i)) for i in range(10)] + [(30, None), (31, "")]
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert {got[i] for i in range(6)} == {0} and all(got[10 + i] == 10 + i for i in range(10)) and got[31] == 30


def test_similar_documents_are_proposed_by_fingerprints(spark, monkeypatch):
    """All texts have fingerprints, near ones are tried first, and no pair in a component of theirs again; both kinds are checked."""
    base, rows = words(300, 9).split(), []
    for i in range(6):
        w = list(base)
        w[150 + 7 * i] = "changed"
        rows.append((i, " ".join(w)))
    rows += [(10 + i, words(300, 500 + i)) for i in range(5)] + [(20, " ".join(base[:250])), (30, None), (31, ""), (None, "no id")]
    rows += [(40, "x " * 600), (41, "x " * 500 + words(90, 8))]  # one fingerprint, as nearly all shingles are one; as sets not alike
    given, asked, near_pairs, alike = [], [], simhash.near_pairs, simhash._alike
    monkeypatch.setattr(simhash, "near_pairs", lambda fps, *a, **kw: given.append({r["fp"] % 2**64 for r in fps.collect()}) or near_pairs(fps, *a, **kw))
    monkeypatch.setattr(simhash, "_alike", lambda docs, texts, pairs, *a: asked.append({(r["a"], r["b"]) for r in pairs.collect()}) or alike(docs, texts, pairs, *a))
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r["doc_id"] is not None}
    own = {i: simhash.fingerprint((t or "").encode(), 5) for i, t in rows if i is not None}
    assert given == [set(own.values())]
    assert asked[0] and all((own[a] ^ own[b]).bit_count() <= simhash.RADIUS for a, b in asked[0]) and (40, 41) in asked[0]
    linked = {i for p in asked[0] for i in p} & set(range(6))
    assert not any(a in linked and b in linked for a, b in set().union(*asked[1:]))
    assert got == {i: 0 if i < 6 or i == 20 else 30 if i == 31 else i for i in own}


def test_similar_documents_cut_and_lengthened(spark):
    rows, want = [], {}
    for k, (n, m) in enumerate([(200, 180), (200, 165), (1000, 900), (1000, 820)] * 6):
        w = words(n, 900 + k).split()
        a = 100 * k
        rows += [(a, " ".join(w)), (a + 1, " ".join(w[:m])), (a + 2, " ".join(w[n - m :]))]  # cut at either end; the whole text has a block more
        want |= {a: a, a + 1: a, a + 2: a}
    for k in range(20):
        w = words(20, 2000 + k).split()
        a = 100_000 + 10 * k
        rows += [(a, " ".join(w)), (a + 1, " ".join([*w[:-1], "changed"])), (a + 2, " ".join([*w, "added"]))]
        want |= {a: a, a + 1: a, a + 2: a}
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == want


def test_similar_documents_beside_the_head(spark):
    common = words(92, 77)  # all share 88 shingles; only the last two are 0.8 alike, and neither is like the first
    rows = [(i, f"{common} {words(16, 3000 + i)}") for i in range(70)] + [(i, f"{common} {words(8, 3000 + i)}") for i in (70, 71)]
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: min(i, 70) for i in range(72)}


def test_representatives_of_repeated_rows(spark, docs):
    text = words(40, 5)
    rows = [(5, text, "x"), (5, text, "x"), (5, words(40, 6), "y"), (6, text, "z"), (7, words(40, 7), "w"), (None, text, "n"), (None, text, "n")]
    df = spark.createDataFrame(rows, "doc_id int, text string, rows string")
    got = simhash.representatives(df)
    assert got.columns == df.columns and sorted(map(str, (tuple(r) for r in got.collect()))) == sorted(map(str, [rows[0], rows[2], rows[4], rows[5], rows[6]]))
    assert simhash.representatives(df.limit(0)).count() == 0 and simhash.similar_documents(docs.limit(0)).count() == 0
    single = simhash.representatives(df.where("rows in ('x', 'z', 'w')").dropDuplicates()).collect()
    assert sorted(r["doc_id"] for r in single) == [5, 7]


def test_similar_documents_large_group(spark):
    """A thousand near copies round a text that is not the one of least id, which is unlike many of them."""
    r = random.Random(8)
    base = words(100, 81).split()

    def edited(n):
        w = list(base)
        for k in r.sample(range(100), n):
            w[k] = "z" + str(r.random())[2:]
        return " ".join(w)

    rows = [(0, edited(3))] + [(i, edited(r.choice([1, 1, 2, 2, 3]))) for i in range(1, 1200)]
    got = {g["doc_id"]: g["component_id"] for g in simhash.similar_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    sets = [{" ".join(w[i : i + 5]) for i in range(len(w) - 4)} for w in (t.split() for _, t in rows)]
    names: dict = {}
    m = np.zeros((len(rows), 1 + sum(map(len, sets))), np.float32)
    for i, s in enumerate(sets):
        m[i, [names.setdefault(x, len(names)) for x in s]] = 1
    size, both = m.sum(axis=1), m @ m.T
    link = both >= 0.8 * (size[:, None] + size[None, :] - both) - 1e-4
    low = np.arange(len(rows))
    while True:
        new = np.where(link, low[None, :], len(rows)).min(axis=1)
        if (new == low).all():
            break
        low = new
    assert len(set(low)) < len(rows) / 2 and [got[i] for i in range(len(rows))] == low.tolist()


def test_similar_documents_same_words(spark):
    w = words(400, 78).split()
    a = sum((w[k : k + 4] for k in range(396, -1, -4)), [])  # the same set of words in another order
    b = w[2:] + w[:2]
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_documents(spark.createDataFrame([(1, " ".join(a)), (2, " ".join(w)), (3, " ".join(b))], "doc_id long, text string")).collect()}
    assert got == {1: 1, 2: 2, 3: 2}


def test_language(docs, spark):
    en, fr = "the thing that was another shown with this ".split(), "être où déjà une élève français très ça ".split()
    r = random.Random(1)
    rows = [(i, " ".join(r.choices(en if i % 2 else fr, k=r.randint(5, 60))), "en" if i % 2 else "fr") for i in range(300)]
    rows += [(1000, None, "en"), (1001, "123 ...", "en"), (1002, "", None)]
    got = langid.identify(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()
    assert all(g["held_out"] == (zlib.crc32(str(g["doc_id"]).encode()) % 4 == 2) for g in got)
    held = [g for g in got if g["held_out"] and g["doc_id"] < 1000]
    lang = {i: x for i, _, x in rows}
    assert sum(g["lang_pred"] == lang[g["doc_id"]] for g in held) >= 0.97 * len(held)
    assert {g["lang_pred"] for g in got if g["doc_id"] >= 1000} == {"und"} and all(0 <= g["score"] <= 1 for g in got)
    assert langid.identify(docs.limit(0)).count() == 0
    assert len(langid.identify(docs).collect()) == docs.count()


def test_convolution_by_lookup_is_convolution():
    net = langid.Net(["a", "b"]).freeze()
    x = langid.windows_of(b"Some bytes, " * 30)[0]
    want = np.concatenate([np.maximum(np.stack([sum(c[k][x[:, p + k]] for k in range(w)) for p in range(x.shape[1] - w + 1)]).max(axis=0), 0) for w, c in zip(langid.WIDTHS, net.conv, strict=True)], axis=1)
    assert np.allclose(net.pooled(x), want, atol=1e-5)


def test_quality(docs, texts, spark):
    got = {r["doc_id"]: r for r in quality.judge(docs).collect()}
    for i, t in texts:
        w = re.findall("[^ \t\n\x0b\f\r]+", t)
        tri = [tuple(w[k : k + 3]) for k in range(len(w) - 2)]
        c = Counter(tri)
        marked = {k + o for k, x in enumerate(tri) if c[x] > 1 for o in range(3)}
        lines = [x for x in t.split("\n") if re.search("[^ \t\n\x0b\f\r]", x)]
        g = got[i]
        assert (g["n_words"], g["word_chars"], g["n_symbols"], g["n_dup_lines"], g["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(marked))
        assert g["base_failed"] == (len(w) < 50 or 100 * len(marked) > 50 * len(w)) and not (g["base_failed"] and g["kept"])
    rows = [(i, words(200, i), "en", "a") for i in range(300)] + [(1000 + i, " ".join(x + "***" for x in words(200, 2000 + i).split()), "en", "a") for i in range(10)]
    kept = {r["doc_id"]: r["kept"] for r in quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert sum(kept[i] for i in range(300)) >= 298 and not any(kept[1000 + i] for i in range(10))
    assert quality.judge(docs.limit(0)).count() == 0


def test_quality_estimate_is_the_least_determinant(spark):
    """Against a plain search from many random subsets, on two groups of which a fifth lies apart."""
    r, rows, plain = np.random.default_rng(7), [], {}
    mix = r.normal(size=(quality.DIM, quality.DIM)) * 0.3 + np.eye(quality.DIM)

    def steps(z, keep, factor=quality.consistency(quality.SHARE, quality.DIM)):
        h, det = int(quality.SHARE * len(z)), np.inf
        while True:
            c = np.cov(z[keep].T, bias=True) * factor + np.diag(quality.FLOOR**2)
            mu, new = z[keep].mean(axis=0), np.linalg.slogdet(c)[1]
            if new >= det - 1e-9:
                return det, mu, c
            det = new
            d2 = np.einsum("ij,jk,ik->i", z - mu, np.linalg.inv(c), z - mu)
            keep = np.argsort(d2)[:h]

    for g, n in (("a", 900), ("b", 500)):
        z = r.normal(size=(n, quality.DIM)) @ mix * 0.4 + 2
        z[: n // 5] += 3 * r.normal(size=quality.DIM) + 2
        rows += [(g, x.tolist()) for x in z]
        plain[g] = min((steps(z, r.choice(n, 3 * quality.DIM, replace=False)) for _ in range(60)), key=lambda x: x[0]), z
    got = {x["g"]: x for x in quality.fit(spark.createDataFrame(rows, "g string, z array<double>")).collect()}
    for g, ((_, mu, c), z) in plain.items():
        near = np.einsum("ij,jk,ik->i", z - mu, np.linalg.inv(c), z - mu) <= quality.chi2_quantile(0.975, quality.DIM)
        c = np.cov(z[near].T, bias=True) * quality.consistency(0.975, quality.DIM) + np.diag(quality.FLOOR**2)
        mu = z[near].mean(axis=0)
        d = lambda m, p: np.einsum("ij,jk,ik->i", z - m, p, z - m)
        want, have = d(mu, np.linalg.inv(c)), d(np.array(got[g]["mean"]), np.array(got[g]["prec"]).reshape(quality.DIM, -1))
        limit = quality.chi2_quantile(1 - 1e-4, quality.DIM)
        assert ((want > limit) == (have > limit)).mean() >= 0.99 and np.corrcoef(want, have)[0, 1] > 0.99
        assert (have[: len(z) // 5] > limit).all() and (have[len(z) // 5 :] <= limit).mean() >= 0.98


def test_chat_round_trip(spark):
    r = random.Random(2)
    pieces = ["~", "~0", "~1", "<|turn|>", "<|end|>\n", "</s>", "[INST]", "[/INST]", "\n", "é🙂", "word ", "<<SYS>>"]
    rows = []
    for c in range(25):
        for t in range(r.randint(1, 7)):
            rows.append((c, t, r.choice(["user", "assistant", "system", "a\nb", None]), r.choice([None, "", "".join(r.choices(pieces, k=12)), words(r.randint(1, 700), c * 10 + t)]), "clash"))
    rows += [(None, 0, "user", "x", "c"), (99, 1, "assistant", "b", "c"), (99, 1, "assistant", "a", "c"), (99, None, "system", "s", "c")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, window string")
    by = defaultdict(list)
    for c, t, role, text, _ in rows:
        by[c].append((-1 if t is None else t, role or "", text or ""))
    got = {g["conv_id"]: g for g in chat.digests(df, 200, 40).collect()}
    assert set(got) == set(by)
    for c, turns in by.items():
        turns.sort()
        said, loss = "".join(f"{a}\n{b}\n" for _, a, b in turns), "".join(b for _, a, b in turns if a == "assistant")
        g = got[c]
        assert (g["n_turns"], g["turns_sha256"], g["loss_chars"], g["loss_sha256"]) == (len(turns), hashlib.sha256(said.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    w = chat.windows(df, 200, 40).collect()
    assert max(Counter(x["conv_id"] for x in w).values()) > 1
    for x in w:  # control strings stand only where the template puts them
        assert x["formatted"].count(chat.TURN) == x["formatted"].count(chat.END) and "[INST]" not in x["formatted"] and "</s>" not in x["formatted"]
    assert chat.digests(df.limit(0)).count() == 0


def test_chat_windows_are_the_greedy_ones(spark):
    """Against a plain version, with conversations of more turns than a block; and a long one in seconds."""
    r = random.Random(6)
    rows = []
    for c, n in enumerate([1, 2, 3, 40, 255, 256, 257, 300, 700]):
        rows += [(c, t, "system" if t == 0 and c % 2 else r.choice(["user", "assistant"]), words(r.choice([0, 1, 5, 30, 90]), c * 1000 + t)) for t in range(n)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = defaultdict(list)
    for w in chat.windows(df, 100, 40).orderBy("conv_id", "window").collect():
        got[w["conv_id"]].append((w["first_turn"], w["n_context"]))
    by = defaultdict(list)
    for c, _, role, text in rows:
        by[c].append((role, len(text.split()) + chat.MARKUP))
    for c, turns in by.items():
        head = int(turns[0][0] == "system")
        room = max(1, 100 - (turns[0][1] if head else 0))
        starts, used = [head], 0
        for i in range(head, len(turns)):
            if i > head and used + turns[i][1] > room:
                starts.append(i)
                used = 0
            used += turns[i][1]
        want = [(0, 0)]
        for f in starts[1:]:
            past = max(k for k in range(f - head + 1) if sum(x for _, x in turns[f - k : f]) <= 40)
            want.append((f, head + past))
        assert got[c] == want, c
    began = time.perf_counter()
    long = spark.range(60_000).selectExpr("1L AS conv_id", "id AS turn", "if(id % 2 = 0, 'user', 'assistant') AS role", "concat('turn ', id, ' of many words here') AS text")
    one = chat.digests(long).collect()
    assert one[0]["n_turns"] == 60_000 and time.perf_counter() - began < 60


def test_mixing(docs, spark):
    rows = mixing.mix(docs).collect()
    assert len(rows) == docs.count()
    by = defaultdict(list)
    for r in rows:
        by[r["source"]].append(r)
    total = sum(r["size"] for r in rows)
    assert abs(sum(x[0]["target"] for x in by.values()) - 1.5 * total) < 1e-6 * total
    for own in by.values():
        assert sum(r["taken"] for r in own) == round(own[0]["target"]) and own[0]["target"] <= 2 * own[0]["source_size"] + 1e-9
        assert all(0 <= r["taken"] <= 2 * r["size"] for r in own)
    assert sorted(map(str, rows)) == sorted(map(str, mixing.mix(docs).collect()))
    again = mixing.repeat(docs)
    assert again.columns == docs.columns and again.count() >= docs.count() * 0.5
    assert mixing.mix(docs.limit(0)).count() == 0


def packed(rows, capacity):
    by = defaultdict(list)
    for r in rows:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for o, n in sorted(places):
            assert o == at
            at += n
        assert at <= capacity
    return len(by)


def test_packing(docs, texts):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.tokenizer_path())
    rows = packing.pack(docs).collect()
    n = packed(rows, 2048)
    by = defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
    for i, t in texts:
        ids = [*tok.encode(t, add_special_tokens=False).ids, 0]
        own = sorted(by[i], key=lambda r: r["start"])
        for r in own:
            assert r["ids_crc32"] == zlib.crc32(np.array(ids[r["start"] : r["start"] + r["length"]], "<u4").tobytes())
        assert sum(r["length"] for r in own) == len(ids) * sum(j == i for j, _ in texts)
    assert n <= -(-sum(r["length"] for r in rows) // 2048) + 2
    assert packing.pack(docs.limit(0)).count() == 0


def test_packing_chunks(monkeypatch):
    """Chunks of letters and marks need no pattern; all have the ids of the whole tokenizer, with memos that are full too."""
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.tokenizer_path())
    marks = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
    words_ = ["word", "Word", "WORD", "ÇA", "été", "naïve", "ß", "×", "a×b", "a÷", "don't", "DON'T", "x's", "rock'n'roll", "'s", "s'", "a<|endoftext|>", "a<|", "<|endoftext|>", "42", "a1", "1a", "ª", "µ", "ŒUVRE", "ﬁn", "İst", "a\u0301", "K", "日本", "🙂", "a🙂", "re-do", "_"]
    texts = [w + tail for w in words_ for tail in ["", *marks, "!!", "'s", "''", "$$$", ".%%%", ",'", "<<", "<|", "|>", "»", "é!", "!é"]]
    texts += [" ".join(texts), *marks]
    for memo in (packing.MEMO, 3):
        monkeypatch.setattr(packing, "MEMO", memo)
        packing._tokenizer.clear()
        for _ in range(2):
            for t, raw in zip(texts, packing.encode_bytes([t.encode() for t in texts], "word_bpe_49k.json"), strict=True):
                assert np.frombuffer(raw, "<u4").tolist() == tok.encode(t, add_special_tokens=False).ids, t
    matched = []

    class Counted:
        fullmatch = staticmethod(lambda s, plain=packing.PLAIN: matched.append(s) or plain.fullmatch(s))

    monkeypatch.setattr(packing, "PLAIN", Counted)
    packing._tokenizer.clear()
    packing.encode_bytes([b"Plain words, with marks!! and $$$ or l'eau; a1"], "word_bpe_49k.json")
    assert matched == ["$$$", "l'eau;", "a1"]
    packing._tokenizer.clear()


@pytest.mark.parametrize("seed", range(6))
def test_packing_plan(seed):
    r = random.Random(seed)
    count = Counter(r.choice([r.randint(1, 100), r.randint(30, 60), 100, r.randint(45, 55)]) for _ in range(3000))
    rows = []
    for length, low, high, seq, per, at in packing.plan_sequences(count, 100):
        rows += [{"sequence_id": seq + (k - low) // per, "offset": at + (k - low) % per * length, "length": length} for k in range(low, high)]
    assert Counter(x["length"] for x in rows) == count
    used = packed(rows, 100)
    assert used <= max(sum(k * v for k, v in count.items()) / 100, sum(v for k, v in count.items() if k > 50)) * 1.06 + 2


def test_language_model(docs, texts):
    c = Counter()
    for i, t in texts:
        if i is None or zlib.crc32(str(i).encode()) % 7 != 2:
            c.update(re.findall(b"[^ \t\n\x0b\f\r]+", t.encode().lower()))
            c[None] += 1
    n, v = sum(c.values()), len(c)
    rows = lm.score(docs).collect()
    assert len(rows) == len(texts)
    by = {r["doc_id"]: r for r in rows}
    for i, t in texts:
        w = [*re.findall(b"[^ \t\n\x0b\f\r]+", t.encode().lower()), None]
        r = by[i]
        assert r["n_tokens"] == len(w) and r["n_known"] == sum(c[x] > 0 for x in w) and r["train_tokens"] == n
        assert math.isclose(r["base_score"], sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w), rel_tol=1e-9)
        assert math.isfinite(r["score"]) and r["score"] < 0
        assert (r["n_once"], r["n_twice"]) == tuple(sum(c[x] == k for x in w[:-1]) for k in (1, 2))
    assert lm.score(docs.limit(0)).count() == 0


def test_language_model_is_a_distribution_and_carries_state():
    net = lm.Gru(60, np.arange(60, 0, -1).astype(float), 50, 10)
    r = np.random.default_rng(0)
    net.wc += r.normal(0, 0.3, net.wc.shape)
    net.wi += r.normal(0, 0.3, net.wi.shape)
    h = r.normal(size=(1, lm.HIDDEN)).astype(np.float32)
    y = np.arange(lm.FIRST + 60)
    assert math.isclose(np.exp(net.log_probs(np.repeat(h, len(y), 0), y)).sum(), 1, rel_tol=1e-4)
    texts = [r.integers(0, 62, n) for n in (1, 63, 64, 65, 200, 130)]
    one = np.array([lm.log_likelihoods(net, [t])[0] for t in texts])
    assert np.allclose(lm.log_likelihoods(net, texts), one, rtol=1e-4)
    h, total, last = np.zeros((1, lm.HIDDEN), np.float32), 0.0, len(net.emb) - 1
    for s in texts[4]:
        h, _ = net.step(net.gates()[[last]], h)
        total, last = total + net.log_probs(h, np.array([s]))[0], s
    assert math.isclose(total, one[4], rel_tol=1e-4)


def test_language_model_gradient():
    net = lm.Gru(30, np.ones(30), 5, 5)
    h, y = np.random.default_rng(1).normal(size=(7, lm.HIDDEN)).astype(np.float32), np.array([0, 1, 2, 3, 9, 20, 31])
    grads = [np.zeros_like(p) for p in net.learned()]
    loss, gh = net.output_gradient(h, y, grads)
    assert math.isclose(loss, -net.log_probs(h, y).sum(), rel_tol=1e-4)
    up, down = h.copy(), h.copy()
    up[2, 3] += 1e-2
    down[2, 3] -= 1e-2
    assert abs((net.log_probs(down, y).sum() - net.log_probs(up, y).sum()) / 2e-2 - gh[2, 3]) < 1e-2


def test_language_model_gradient_through_time():
    """All that is learned, by differences, over a window with a text's start inside; in double precision."""
    r = np.random.default_rng(3)
    net = lm.Gru(50, np.ones(50), 5, 5)
    for name in ("emb", "wx", "uh", "b", "wc", "wi", "bc", "bi"):
        p = getattr(net, name).astype(np.float64)
        setattr(net, name, p + (r.normal(0, 0.2, p.shape) if name != "bi" else 0))
    start = len(net.emb) - 1
    xs, ys = r.integers(0, start, (3, 9)), r.integers(0, start, (3, 9))
    xs[1, 4], ys[1, 3] = start, start
    h = r.normal(0, 0.5, (3, lm.HIDDEN))
    _, grads, n, _ = lm.window_gradient(net, xs, ys, h)
    assert n == 26
    for p, g in zip(net.learned(), grads, strict=True):
        for at in [tuple(r.integers(0, k) for k in p.shape) for _ in range(12)] + [np.unravel_index(np.abs(g).argmax(), g.shape)]:
            if p[at] < -1e3:  # places without a word
                continue
            old, e = p[at], 1e-5
            p[at] = old + e
            up = lm.window_gradient(net, xs, ys, h)[0]
            p[at] = old - e
            down = lm.window_gradient(net, xs, ys, h)[0]
            p[at] = old
            assert math.isclose((up - down) / (2 * e), g[at], rel_tol=1e-4, abs_tol=1e-6)


def test_language_model_rounds_average_by_tokens(spark):
    """Parts that train and are averaged: better than untrained on unseen texts; averaging is by tokens."""
    import pandas as pd

    r = random.Random(0)
    text = lambda: " ".join("abcdefghij"[(k + i) % 10] for i in range(r.randint(5, 30)) for k in [r.randint(0, 0)])
    rows = [(i, text()) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    words_ = list("abcdefghij")
    net = lm.Gru(10, np.full(10, 500.0), 1, 300)
    unseen = [np.array([*("abcdefghij".index(w) + lm.FIRST for w in text().split()), lm.END]) for _ in range(30)]
    before = lm.log_likelihoods(net, unseen).sum()
    for _ in range(4):
        net = lm.round_of(net, words_, docs.select("text"))
    assert lm.log_likelihoods(net, unseen).sum() > 0.9 * before
    pdf = pd.DataFrame({"part": [1, 0], "tokens": [30, 10], "weights": [np.array([1.0, 2.0]).tobytes(), np.array([5.0, 6.0]).tobytes()]})
    assert np.allclose(np.frombuffer(lm.averaged(pdf)["weights"][0]), [2.0, 3.0])
    assert lm.round_of(net, words_, docs.select("text").limit(0)) is net


def test_language_model_networks_are_averaged_without_tables(spark, monkeypatch):
    """A round writes no file, which would cost a process of the executor each; in groups of any size the average is the same."""
    docs = spark.createDataFrame([(words(30, 9000 + i),) for i in range(60)], "text string").repartition(5)
    kept = lambda: sorted(p for p in Path(durable.own_folder(spark).removeprefix("file:")).rglob("*.parquet"))
    vocabulary, before, found = words(30, 9000).split()[:10], kept(), []
    for fan in (64, 2):
        monkeypatch.setattr(lm, "FAN", fan)
        found.append(lm.round_of(lm.Gru(10, np.full(10, 500.0), 1, 300), vocabulary, docs).packed())
    assert kept() == before
    assert np.allclose(*found, atol=1e-5) and not np.allclose(found[0], lm.Gru(10, np.full(10, 500.0), 1, 300).packed(), atol=1e-3)


def test_language_model_counts_sum_after_the_shuffle(spark, docs, monkeypatch):
    """Sums of words follow their shuffle, so no task of the workers that count holds a table of words in the JVM too; counts are those of all training words."""
    plans, plain = [], lm.cut
    monkeypatch.setattr(lm, "cut", lambda df, tag: plans.append((tag, df._jdf.queryExecution().executedPlan().toString())) or plain(df, tag))
    counts, *_ = lm.fit(docs)
    plan = dict(plans)["counts"]
    assert plan.count("Exchange") == 1 and plan.index("HashAggregate") < plan.index("Exchange") < plan.index("MapInArrow")
    assert "HashAggregate" not in plan[plan.index("Exchange") :]
    learn = docs.where(~lm.held_out(docs["doc_id"])).collect()
    ascii_lower = lambda t: "".join(c.lower() if "A" <= c <= "Z" else c for c in t)
    assert {r["word"]: r["n"] for r in counts.collect()} == Counter(w for r in learn for w in re.findall(r"[^ \t\n\x0b\f\r]+", ascii_lower(r["text"] or "")))


def test_language_model_trains_on_every_text(spark, monkeypatch):
    rows = [(i, f"text{i} {words(20, 7000 + i)}") for i in range(300)] + [(None, "text without an id")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    learn = Counter(t for i, t in rows if i is None or zlib.crc32(str(i).encode()) % 7 != 2)
    for least, times in ((1, 1), (lm.LEAST_TOKENS, lm.ROUNDS)):  # a large corpus: each text in one round; a small one: all in each
        rounds = []
        monkeypatch.setattr(lm, "LEAST_TOKENS", least)
        monkeypatch.setattr(lm, "round_of", lambda net, w, texts, seen=rounds: seen.append([r["text"] for r in texts.collect()]) or net)
        lm.fit(docs)
        assert len(rounds) == lm.ROUNDS and all(rounds)
        assert Counter(t for r in rounds for t in r) == Counter({t: times * n for t, n in learn.items()})


def test_language_model_trains_to_the_last_token(monkeypatch):
    """Targets of a call are all tokens of all texts, whatever the streams leave over."""
    seen, gradient = [], lm.window_gradient
    monkeypatch.setattr(lm, "window_gradient", lambda net, xs, ys, h: seen.append(ys[ys < len(net.emb) - 1]) or gradient(net, xs, ys, h))
    texts = [np.array([*np.random.default_rng(i).integers(0, 12, 37 + i % 11), lm.END]) for i in range(100)]
    lm.Trainer(lm.Gru(10, np.ones(10), 1, 1)).on(texts)
    assert sorted(np.concatenate(seen)) == sorted(np.concatenate(texts))


def test_language_model_words_of_odd_texts():
    import pyarrow as pa

    texts = [None, "", " \t\x0b\n", "A b\x0cÄ  a\r", "x\x1cy\xa0z", " 🙂\x00q ", "end"]
    plain = [re.findall(b"[^ \t\n\x0b\f\r]+", (t or "").encode().lower()) for t in texts]
    bad = pa.StringArray.from_buffers(1, pa.array([0, 5], pa.int32()).buffers()[1], pa.py_buffer(b"a\xff B "))
    for column, of in ((pa.array(["skipped", *texts]).slice(1), plain), (bad, [["a\ufffd".encode(), b"b"]])):
        words_, own = lm.split(column)
        assert [w.encode() for w in words_.to_pylist()] == [w for t in of for w in t] and own.tolist() == [len(t) for t in of]
    batch = pa.RecordBatch.from_arrays([pa.array(["skipped", *texts])], ["text"])
    counted = Counter()
    for part in lm.counts_of([batch, batch.slice(3)]):
        for w, n in zip(part["word"].to_pylist(), part["n"].to_pylist(), strict=True):
            counted[w.encode()] += n
    assert counted == Counter([w for t in plain + plain[2:] for w in t] + [b"skipped"])


def test_language_model_long_texts_take_few_windows(monkeypatch):
    """A window is longer where few texts are left; scores are those of plain steps."""
    net, r, calls, plain = lm.Gru(60, np.arange(60, 0, -1).astype(float), 50, 10), np.random.default_rng(2), [], lm.Gru.log_probs
    net.wc += r.normal(0, 0.3, net.wc.shape)
    net.wi += r.normal(0, 0.3, net.wi.shape)
    texts = [r.integers(0, 62, n) for n in (1, 20_000, 300)]
    monkeypatch.setattr(lm.Gru, "log_probs", lambda self, h, y: calls.append(len(y)) or plain(self, h, y))
    found = lm.log_likelihoods(net, texts)
    assert sum(calls) == sum(map(len, texts)) and len(calls) <= 4
    for k in (0, 2):
        h, states, last = np.zeros((1, lm.HIDDEN), np.float32), [], len(net.emb) - 1
        for s in texts[k]:
            h, _ = net.step(net.gates()[[last]], h)
            states.append(h[0])
            last = s
        assert math.isclose(plain(net, np.array(states), texts[k]).sum(), found[k], rel_tol=1e-4)


def test_language_model_rare_words_are_shuffled_once(docs):
    plan = lm.score(docs)._jdf.queryExecution().executedPlan().toString()
    assert "explode(rest" in plan and not re.search(r"hashpartitioning\(row#\d+L?, word#", plan)


def test_language_model_softmax_of_large_weights():
    """Scores that exponents cannot hold as they are."""
    net = lm.Gru(60, np.ones(60), 5, 5)
    net.wc += 40
    net.wi[2] -= 60
    h, y = np.ones((62, lm.HIDDEN), np.float32), np.arange(62)
    h[::2] *= -1
    a, b = net.log_probs(h, y), net.log_probs(h[::-1], y)
    assert np.isfinite(a).all() and math.isclose(np.exp(np.where(h[:, 0] > 0, a, b).astype(float)).sum(), 1, rel_tol=1e-4)
    assert math.isclose(net.output_gradient(h, y, [np.zeros_like(p) for p in net.learned()])[0], -a.sum(), rel_tol=1e-4)


def test_language_model_learns():
    r = random.Random(0)
    texts = [np.array([2 + (k + i) % 10 for k in range(r.randint(5, 30))] + [1]) for i in range(300)]
    flat = lm.Gru(10, np.full(10, 500.0), 1, 300)
    before = lm.log_likelihoods(flat, texts[:50]).sum()
    after = lm.log_likelihoods(lm.train(flat, texts, epochs=6), texts[:50]).sum()
    assert after > 0.7 * before


def test_embeddings(spark):
    r = np.random.default_rng(0)
    rows, k = [], 0
    for label in (0, 1, None):
        for base in r.normal(size=(40, 16)):
            for _ in range(int(r.integers(1, 6))):
                rows.append((k, (base + r.normal(size=16) * r.choice([0.0, 0.05, 0.25])).astype(np.float32).tolist(), label, "x"))
                k += 1
    rows += [(k, None, 0, "x"), (k + 1, [0.0] * 16, 0, "x"), (k + 2, [float("nan")] * 16, 0, "x"), (k + 3, [None] + [1.0] * 15, 1, "x"), (k + 4, [1.0] * 4, 0, "x"), (k + 5, [], 0, "x"), (k + 6, [3e-39] * 16, 1, "x")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int, leaf string")
    ok = [(i, np.array(v, np.float64), y) for i, v, y, _ in rows if y is not None and v and None not in v and np.isfinite(v).all() and np.any(v)]
    link = defaultdict(set)
    for i, v, y in ok:
        for j, w, z in ok:
            if i < j and y == z and len(v) == len(w) and v @ w / (np.linalg.norm(v) * np.linalg.norm(w)) >= 0.93:
                link[i].add(j)
                link[j].add(i)
    low = {i: i for i, *_ in rows}
    while True:
        new = {i: min([low[i], *(low[j] for j in link[i])]) for i in low}
        if new == low:
            break
        low = new
    for kw in ({}, {"leaf": 24, "block": 8, "trees": 10}):
        got = {g["vec_id"]: g for g in embeddings.near_duplicates(df, **kw).collect()}
        assert len(got) == len(rows)
        wrong = sum(abs(got[i]["n_links"] - len(link[i])) for i in low)
        assert wrong <= (0 if not kw else 0.02 * sum(map(len, link.values())))
        if not kw:
            assert all(got[i]["component_id"] == low[i] and got[i]["kept"] == (low[i] == i) for i in low)
    assert embeddings.near_duplicates(df.limit(0)).count() == 0


def _vectors(spark, n, seed=4):
    """One label; half the vectors in groups of near copies, a tenth in one group."""
    r = np.random.default_rng(seed)
    base = r.normal(size=(n // 2 + n // 8, 32))
    near = base[r.integers(0, n // 8, n - len(base))]
    near[: n // 10] = base[0]
    v = np.concatenate([base, near + r.normal(size=near.shape) * r.choice([0.05, 0.15, 0.22, 0.27], (len(near), 1))])
    return v, spark.createDataFrame([(i, x.tolist(), 1) for i, x in enumerate(v)], "vec_id long, embedding array<double>, label int")


def test_embeddings_in_labels_of_many_leaves(spark):
    """Far more vectors than a leaf holds: links of every twentieth vector against all rows."""
    n = 6000
    v, df = _vectors(spark, n)
    got = {g["vec_id"]: g for g in embeddings.near_duplicates(df).collect()}
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    want = (u[::20] @ u.T >= 0.93).sum(axis=1) - 1
    have = np.array([got[i]["n_links"] for i in range(0, n, 20)])
    assert len(got) == n and (have <= want).all() and want.sum() > n and have.sum() >= 0.97 * want.sum()
    assert (have[want > 0] > 0).mean() >= 0.97


def test_embedding_leaves_grow_with_the_vectors(spark):
    rows = []
    for n in (2000, 8000):
        _, df = _vectors(spark, n)
        one = df.selectExpr("vec_id AS did", "embedding AS vec", "'x' AS space")
        rows.append(embeddings.leaves(one).count())
    assert math.log(rows[1] / rows[0]) / math.log(4) <= 1.2, rows


def test_licenses(docs):
    index = licenses.Index()
    r = random.Random(1)
    for t, (name, line) in enumerate(licenses.TEMPLATES):
        text = words(50, t) + "\n" + line + " " + words(40, t + 100)
        found = licenses.scan(text.encode(), index)
        assert len(found) == 1 and licenses.TEMPLATES[found[0][0]][0] == name and found[0][3] == found[0][4], (name, found)
        assert re.findall("[A-Za-z0-9]+", text[found[0][1] : found[0][2]]) == re.findall("[A-Za-z0-9]+", line)
        w = line.split()
        if len(w) > 20:  # a few words lost or changed
            for k in r.sample(range(4, len(w) - 4), 2):
                w[k] = "changed"
            del w[len(w) // 2]
            got = licenses.scan(("é " + " ".join(w)).encode(), index)
            assert got and licenses.TEMPLATES[got[0][0]][0] == name and got[0][3] < got[0][4]
    assert licenses.scan(words(400, 7).encode(), index) == []
    for name, text in licenses.WHOLE:  # every seventh word of a whole text changed, in a comment block
        w = text.split()
        for k in range(5, len(w), 7):
            w[k] = "other"
        body = "\n".join(" * " + " ".join(w[k : k + 12]) for k in range(0, len(w), 12))
        got = licenses.scan(f"/* {words(30, 3)}\n{body}\n */ {words(30, 4)}".encode(), index)
        assert (name, len(text.split()) > 40) in [(licenses.TEMPLATES[t][0], licenses.TEMPLATES[t][1] == text) for t, *_ in got] or len(w) <= 40, (name, got)
    rows = [(x["doc_id"], x["license"]) for x in licenses.find(docs).collect()]
    assert sorted(rows) == [(10, "MIT"), (10, "Proprietary")]
    assert licenses.find(docs.limit(0)).count() == 0


def test_alignment_is_the_best_in_its_band():
    r = random.Random(0)
    for _ in range(60):
        a, b = [r.randint(1, 3) for _ in range(r.randint(1, 6))], [r.randint(1, 3) for _ in range(r.randint(0, 8))]
        # whole table, no band
        s = [[0.0] * (len(b) + 1)] + [[-9e9] * (len(b) + 1) for _ in a]
        for i in range(1, len(a) + 1):
            for j in range(len(b) + 1):
                s[i][j] = max([s[i - 1][j] + licenses.GAP] + ([s[i - 1][j - 1] + (1 if a[i - 1] == b[j - 1] else licenses.MISMATCH), s[i][j - 1] + licenses.GAP] if j else []))
        assert math.isclose(licenses.align(a, b, 0, 20)[3], max(s[-1]), abs_tol=1e-9)


def test_pipeline(spark, docs, tmp_path):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    base = docs.select("doc_id", "text", "lang", "source", "n_chars")
    (tmp_path / "sf").mkdir()
    base.write.parquet(str(tmp_path / "sf" / "documents.parquet"))
    out = corpus_pipeline.run(spark, str(tmp_path / "sf")).collect()
    packed(out, 2048)
    kept = {r["doc_id"] for r in out}
    assert 3 not in kept and 7 not in kept and 1 not in kept and 0 in kept  # null, no letter, copy
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, base, "").columns == base.columns


def test_queries_are_registered():
    assert len(queries.queries()) == 10 and set(queries.oracle_sql()) <= set(queries.queries())
