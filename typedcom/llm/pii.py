"""Personal data by patterns and by a semi-Markov conditional random field.

The base is a fixed set of patterns over the whole text.  The field then reads the words around
anything that holds a digit or an @ sign, or an address spelled out, and scores whole candidate spans
of up to LONGEST words and WIDEST characters: how many digits they have and whether their checksum
holds, their form as a whole, what stands before them.  A dynamic programme over span ends, whose
lengths are bounded, picks boundaries and kinds together.  No span away from such places passes the
checks below, so only the neighbourhoods are decoded; those whose words overlap are decoded as one, so
none is cut by another's end.  Spans that the field adds must pass the kind's own check (digits,
checksum, form); they never change those of the base.  Work grows with the length of the text, whatever
its words: a word is looked at by at most LONGEST * LONGEST spans, and spans wider than WIDEST not at all.

The field is trained here, in numpy, on sentences made from templates with a fixed seed.

Nulls: a null text is an empty one, without spans; a null doc_id keeps its row.  Repeated rows give a row
each.  Ties: of segmentations of equal score the one of shorter last span, then of the kind named first.
An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import random
import re
from bisect import bisect_right
from collections import deque
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.remote import task
from .common import small

#: Kinds of the base, in order, then those that only the field finds.
KINDS = ("email", "ip", "card", "phone", "secret")
#: Words around a place: those of the longest span and the three before it that its features read.
LONGEST, REACH = 7, 10
#: Characters of the widest span that the field adds; the base has no bound.
WIDEST = 1024
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a run of digits is taken whole, as backing off inside it cannot help
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGITS = re.compile("[0-9]+")
_WORD = re.compile(r"\S+")


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        total += n if k % 2 == 0 else n * 2 - 9 * (n > 4)
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind) of the fixed patterns, leftmost and without overlap in each kind."""
    out, after, at = [], 0, text.find("@")
    while at >= 0:
        # an address is found from its @ sign: the run of local characters before it, not before the last match
        begin = at
        while begin > after and (text[begin - 1].isascii() and (text[begin - 1].isalnum() or text[begin - 1] in "._%+-")):
            begin -= 1
        m = _DOMAIN.match(text, at + 1) if begin < at else None
        if m:
            out.append((begin, m.end(), 0))
            after = m.end()
        at = text.find("@", max(at + 1, after))
    if not _DIGITS.search(text):
        return out
    for m in _IP.finditer(text):
        if all(int(x[-4:]) <= 255 and len(x.lstrip("0")) <= 3 for x in m.group().split(".")):
            out.append((*m.span(), 1))
    for kind, pattern, low, high in ((2, _CARD, 14, 19), (3, _PHONE, 10, 15)):
        for m in pattern.finditer(text):
            digits = "".join(_DIGITS.findall(m.group()))
            if low <= len(digits) <= high and (kind == 3 or luhn(digits)):
                out.append((*m.span(), kind))
    return sorted(out, key=lambda s: (s[0], s[2]))


# features of whole spans

_HINT = {"secret": 0, "password": 0, "passwd": 0, "token": 0, "key": 0, "api": 0, "apikey": 0, "pwd": 0, "phone": 1, "tel": 1, "call": 1, "mobile": 1, "fax": 1, "card": 2, "visa": 2, "mastercard": 2, "credit": 2, "mail": 3, "email": 3, "contact": 3, "ip": 4, "host": 4, "server": 4, "address": 4}
_WORD_MAIL = re.compile(r"[a-z0-9._%+-]+ ?(?:[\[({<] ?at ?[\])}>]| at |@) ?[a-z0-9-]+(?: ?(?:[\[({<] ?dot ?[\])}>]| dot |\.) ?[a-z0-9-]+)+", re.I)
#: Every span that passes() accepts holds one of these.
_TRIGGER = re.compile(r"[\d@]+|[\[({<] ?at ?[\])}>]| at (?= ?[a-z0-9-]+ ?(?:[\[({<] ?dot ?[\])}>]| dot |\.) ?[a-z0-9-])", re.I)
_FOUR = re.compile(r"\d{1,3}(?: ?(?:\.|\[\.\]) ?\d{1,3}){3}")
_DIAL = re.compile(r"[+(]?[0-9][ ().0-9/-]+[0-9]")
#: An added phone number begins with + or is written in groups of three, three and four: other long numbers are not phones.
_DIALLED = re.compile(r"\+[0-9][ ().0-9-]+[0-9]|(?:[0-9]{1,3}[ .-])?(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}")
_CARDLIKE = re.compile(r"[0-9]{4}(?:[ ._/-]?[0-9]{2,7}){2,4}")
_HEX = re.compile(r"[0-9a-f]{16,}|[0-9A-F]{16,}")
_CODE = re.compile(r"[A-Za-z0-9_/+=-]{18,}")
_ASSIGN = re.compile(r"(?:pass(?:word|wd)?|pwd|secret|token|(?:api[_-]?)?key)[\"']?\s*[=:]\s*[\"']?", re.I)


_OPENING, _CLOSING = "\"'`,;:!?[{<", "\"'`.,;:!?]}>"


def trimmed(text: str, start: int, end: int) -> tuple[int, int]:
    """The span without quotes and closing punctuation, and without a leading assignment."""
    if m := _ASSIGN.match(text, start, end):
        start = m.end()
    s = text[start:end]
    start = end - len(s := s.lstrip(_OPENING))
    return start, start + len(s.rstrip(_CLOSING))


def span_features(text: str, words: list[tuple[int, int]], i: int, j: int) -> list[int]:
    """Indexes of the features that hold for the words i to j (j not included) as one span."""
    if words[j - 1][1] - words[i][0] > WIDEST:
        return [0, 1 + min(j - i, LONGEST) - 1]
    start, end = trimmed(text, words[i][0], words[j - 1][1])
    s = text[start:end]
    digits = "".join(_DIGITS.findall(s))
    n = len(digits)
    on = [0, 1 + min(j - i, LONGEST) - 1]
    on.append(8 + (0 if n == 0 else 1 if n < 4 else 2 if n < 7 else 3 if n < 10 else 4 if n == 10 else 5 if n < 14 else 6 if n <= 19 else 7))
    if ("@" in s or "at" in s.lower()) and _WORD_MAIL.fullmatch(s):
        on.append(16)
    if n <= 12 and _FOUR.fullmatch(s) and all(int(x) <= 255 for x in _DIGITS.findall(s)):
        on.append(17)
    if 14 <= n <= 19 and _CARDLIKE.fullmatch(s):
        on.append(18 if luhn(digits) else 19)
    if 10 <= n <= 15 and _DIAL.fullmatch(s):
        on.append(20)
        if s[0] == "+":
            on.append(21)
        if "(" in s or s.count("-") + s.count(".") + s.count(" ") >= 2:
            on.append(22)
    plain = not (" " in s or "\n" in s)
    if plain and 0 < n < len(s) and _HEX.fullmatch(s):
        on.append(23)
    if plain and 0 < n < len(s) - 4 and _CODE.fullmatch(s) and re.search("[A-Z]", s):
        on.append(24)
    if plain and len(s) == 20 and s[:2].isupper() and s.isalnum() and s == s.upper() and 0 < n < 16:
        on.append(25)
    if _ASSIGN.match(text, words[i][0]) or i and _ASSIGN.fullmatch(text[max(words[max(0, i - 2)][0], start - WIDEST) : start].strip()):
        on.append(26)
    for back in range(max(0, i - 3), i):
        h = _HINT.get(text[words[back][0] : words[back][1]].strip(".,:;=()\"'").lower())
        if h is not None:
            on.append(27 + h)
    if "\n" in s:
        on.append(32)
    if s and not any(c.isdigit() or c == "@" for c in s):
        on.append(33)
    if len(s) < 8:
        on.append(34)
    return on


N_FEATURES, N_LABELS = 35, 1 + len(KINDS)


def segments(text: str, words: list[tuple[int, int]]):
    """Features by end and length, an end at a time: [j - 1][length - 1]."""
    for j in range(1, len(words) + 1):
        yield [span_features(text, words, j - n, j) for n in range(1, min(LONGEST, j) + 1)]


def _scores(seg, w: np.ndarray):
    known: dict = {}  # few sets of features are different

    def score(f):
        if (s := known.get(key := tuple(f))) is None:
            s = known[key] = w[f].sum(axis=0)
        return s

    for row in seg:
        yield np.array([score(f) for f in row])


def _allowed(n: int) -> np.ndarray:
    """Label 0, outside, has spans of one word only."""
    ok = np.zeros((n, N_LABELS))
    ok[1:, 0] = -np.inf
    return ok


def decode(seg, w: np.ndarray, move: np.ndarray) -> list[tuple[int, int, int]]:
    """Best segmentation: (first word, end word, label) of the spans that are not outside.

    Of all words before, two bytes a label are kept; of scores, those of the last LONGEST words.
    """
    best, length, label, each = np.zeros(N_LABELS), bytearray(), bytearray(), np.arange(N_LABELS)
    outside = _allowed(LONGEST)
    # newest first: the best way to be at a word and go on with each label, and from which label
    ahead, come = deque([np.zeros(N_LABELS)], LONGEST), deque([np.zeros(N_LABELS, int)], LONGEST)
    for s in _scores(seg, w):
        total = s + outside[: len(s)] + np.array(ahead)
        n = total.argmax(axis=0)
        best = total[n, each]
        length += bytes((n + 1).tolist())
        label += bytes(np.array(come)[n, each].tolist())
        step = best[:, None] + move
        ahead.appendleft(step.max(axis=0))
        come.appendleft(step.argmax(axis=0))
    out, j, y = [], len(length) // N_LABELS, int(best.argmax())
    while j > 0:
        n, o = length[(j - 1) * N_LABELS + y], label[(j - 1) * N_LABELS + y]
        if y:
            out.append((j - n, j, y))
        j, y = j - n, o
    return out[::-1]


def _logsum(a: np.ndarray, axis: int) -> np.ndarray:
    m = a.max(axis=axis, keepdims=True)
    m = np.where(np.isfinite(m), m, 0)
    return np.log(np.exp(a - m).sum(axis=axis)) + np.squeeze(m, axis)


def gradient(seg, gold: list[tuple[int, int, int]], w: np.ndarray, move: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Log-likelihood of one sentence and its gradient: gold counts less expected ones, by forward and backward sums."""
    m = len(seg)
    s = [x + _allowed(len(x)) for x in _scores(seg, w)]
    fwd = [np.full(N_LABELS, -np.inf) for _ in range(m + 1)]
    come = [np.zeros(N_LABELS)] + [None] * m  # log of all ways to be at word j, by the next label
    for j in range(1, m + 1):
        fwd[j] = _logsum(np.array([s[j - 1][n - 1] + come[j - n] for n in range(1, len(s[j - 1]) + 1)]), 0)
        come[j] = _logsum(fwd[j][:, None] + move, 0)
    z = _logsum(fwd[m], 0)
    gw, gm, score = np.zeros_like(w), np.zeros_like(move), 0.0
    tail = [np.zeros(N_LABELS)] * (m + 1)
    for j in range(m - 1, 0, -1):
        ahead = _logsum(np.array([s[j + n - 1][n - 1] + tail[j + n] for n in range(1, min(LONGEST, m - j) + 1)]), 0)
        tail[j] = _logsum(move + ahead[None, :], 1)
        gm -= np.exp(fwd[j][:, None] + move + ahead[None, :] - z)
    for j in range(1, m + 1):
        for n in range(1, len(s[j - 1]) + 1):
            p = np.exp(s[j - 1][n - 1] + come[j - n] + tail[j] - z)
            gw[seg[j - 1][n - 1]] -= p
    for k, (i, j, y) in enumerate(gold):
        f = seg[j - 1][j - i - 1]
        gw[f, y] += 1
        score += w[f, y].sum()
        if k:
            gm[gold[k - 1][2], y] += 1
            score += move[gold[k - 1][2], y]
    return float(score - z), gw, gm


def made_sentences(n: int, seed: int):
    """Template sentences with their gold segmentation."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("aeinorst") + r.choice("hlndrst") for _ in range(r.randint(1, 4)))
    num = lambda k: "".join(r.choice("0123456789") for _ in range(k))

    def card() -> str:
        d = r.choice("3456") + num(14)
        d += next(c for c in "0123456789" if luhn(d + c))
        sep = r.choice([" ", "-", ".", "_", ""])
        return sep.join(d[k : k + 4] for k in range(0, 16, 4))

    def phone() -> str:
        return r.choice(["+{0} ({1}) {2}-{3}", "({1}) {2}-{3}", "{1}-{2}-{3}", "+{0}-{1}-{2}-{3}", "{1}.{2}.{3}", "+{0} {1} {2} {3}", "{1} {2} {3}"]).format(r.randint(1, 99), "2" + num(2), num(3), num(4))

    def mail() -> str:
        u, h, t = word() + r.choice(["", "." + word(), num(2)]), word(), r.choice(["com", "org", "net"])
        return r.choice(["{}@{}.{}", "{} at {} dot {}", "{} [at] {} [dot] {}", "{}(at){}(dot){}", "{} (at) {} (dot) {}", "{} @ {} . {}"]).format(u, h, t)

    def ip() -> str:
        return r.choice([".", ".", "[.]", " . "]).join(str(r.randint(1, 255)) for _ in range(4))

    def secret() -> str:
        chars = lambda a, k: "".join(r.choice(a) for _ in range(k))
        return r.choice([lambda: "AKIA" + chars("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 16), lambda: f"password={chars('0123456789abcdef', 18)}", lambda: f'token = "{chars("0123456789abcdef", 40)}"', lambda: f"api_key: {chars('ABCDEFabcdefghijkxyz0123456789', 32)}"])()

    def not_luhn() -> str:
        d = num(16)
        return d if not luhn(d) else d[:-1] + str((int(d[-1]) + 1) % 10)

    noise = [lambda: num(r.randint(1, 8)), lambda: f"{r.randint(1, 9)}.{r.randint(0, 9)}.", lambda: f"{r.randint(1900, 2099)}-{num(2)}-{num(2)}", not_luhn, lambda: f"Version {r.randint(1, 9)}.0.", lambda: f"{num(3)},{num(3)}", lambda: f"{num(2)}:{num(2)}", lambda: f"{word()}{num(2)}", lambda: f"at {word()} {num(2)}", lambda: f"{r.randint(300, 999)}.{num(1)}.{num(1)}.{num(1)}", lambda: num(20), lambda: f"@{word()}", lambda: f"{word()} at {word()}"]
    made = [(1, mail), (2, ip), (3, card), (4, phone), (5, secret)]
    hints = {1: ["mail", "email:", "contact"], 2: ["host", "server"], 3: ["card", "visa"], 4: ["tel:", "call", "phone"], 5: ["key", "secret"]}
    for _ in range(n):
        parts = []
        for _ in range(r.randint(1, 3)):
            parts += [(0, word()) for _ in range(r.randint(1, 4))]
            if r.random() < 0.55:
                y, f = r.choice(made)
                if r.random() < 0.3:
                    parts.append((0, r.choice(hints[y])))
                parts.append((y, f() + r.choice(["", "", ".", ","])))
            else:
                parts.append((0, r.choice(noise)()))
        parts += [(0, word())]
        text, words, gold = "", [], []
        for y, p in parts:
            at = len(text)
            own = [(at + m.start(), at + m.end()) for m in re.finditer(r"\S+", p)]
            if y == 5 and len(own) > 1:  # "token = x": the span is the value
                gold += [(len(words) + k, len(words) + k + 1, 0) for k in range(len(own) - 1)] + [(len(words) + len(own) - 1, len(words) + len(own), 5)]
            elif y:
                gold.append((len(words), len(words) + len(own), y))
            else:
                gold += [(len(words) + k, len(words) + k + 1, 0) for k in range(len(own))]
            words += own
            text += p + " "
        yield text, words, gold


@cache
def trained(n: int = 320, passes: int = 6, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """Weights of the field: AdaGrad on the log-likelihood of made sentences."""
    data = [(list(segments(t, w)), g) for t, w, g in made_sentences(n, seed) if all(j - i <= LONGEST for i, j, _ in g)]
    w, move = np.zeros((N_FEATURES, N_LABELS)), np.zeros((N_LABELS, N_LABELS))
    hw, hm = np.full_like(w, 1e-6), np.full_like(move, 1e-6)
    for _ in range(passes):
        for seg, gold in data:
            _, gw, gm = gradient(seg, gold, w, move)
            gw -= 1e-3 * w
            hw += gw * gw
            hm += gm * gm
            w += 0.4 * gw / np.sqrt(hw)
            move += 0.2 * gm / np.sqrt(hm)
    return w, move


def passes(kind: int, s: str) -> bool:
    """The check that a span added by the field must pass."""
    if len(s) > WIDEST:
        return False
    digits = "".join(_DIGITS.findall(s))
    if kind == 0:
        return bool(_WORD_MAIL.fullmatch(s))
    if kind == 1:
        return bool(_FOUR.fullmatch(s)) and all(int(x) <= 255 for x in _DIGITS.findall(s))
    if kind == 2:
        return 14 <= len(digits) <= 19 and luhn(digits) and len(set(digits)) > 2
    if kind == 3:
        return 10 <= len(digits) <= 15 and bool(_DIALLED.fullmatch(s))
    return len(s) >= 12 and bool(digits) and bool(re.search("[A-Za-z]", s))


def neighbourhoods(text: str):
    """Lists of words, as (start, end): REACH words before each possible place and as many after it, as one where they meet."""
    hits = _TRIGGER.finditer(text)
    if (hit := next(hits, None)) is None:
        return
    words = [m.span() for m in _WORD.finditer(text)]
    starts, begin, end = [a for a, _ in words], 0, -1
    while hit is not None:
        low = max(0, bisect_right(starts, hit.start()) - 1 - REACH)
        if low >= end > 0:
            yield words[begin:end]
            begin = low
        elif end < 0:
            begin = low
        end = max(end, min(len(words), bisect_right(starts, hit.end()) + REACH))
        hit = next(hits, None)
    yield words[begin:end]


def field_spans(text: str, w: np.ndarray, move: np.ndarray) -> list[tuple[int, int, int]]:
    """Spans that the field finds, in the neighbourhoods of possible spans."""
    out = []
    for words in neighbourhoods(text):
        for i, j, y in decode(segments(text, words), w, move):
            s, e = trimmed(text, words[i][0], words[j - 1][1])
            if e > s and passes(y - 1, text[s:e]):
                out.append((s, e, y - 1))
    return out


def find(text: str, w: np.ndarray, move: np.ndarray) -> tuple[list, list]:
    """Spans of the base, and all spans."""
    base = base_spans(text)
    more, k, ends = [], 0, sorted(base)
    for s, e, y in field_spans(text, w, move):
        while k < len(ends) and ends[k][1] <= s:
            k += 1
        if all(b[0] >= e or b[1] <= s for b in ends[max(0, k - 4) : k + 8]):
            more.append((s, e, y))
    return base, sorted(base + more, key=lambda x: (x[0], x[2]))


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[y]}:{s}:{e}" for s, e, y in spans)


FOUND = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_spans long"


def found_in(batches, w: list, move: list):
    """Worker: what FOUND names, for each row."""
    w, move = np.array(w), np.array(move)
    for b in small(batches):
        cols: list[list] = [[] for _ in range(7)]
        for text in b.column(1).to_pylist():
            base, spans = find(text or "", w, move)
            for k in range(4):
                cols[k].append(sum(y == k for _, _, y in base))
            cols[4].append(hashlib.sha256(written(base).encode()).hexdigest())
            cols[5].append(written(spans))
            cols[6].append(len(spans))
        yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, pa.int64()) for c in cols[:4]], *[pa.array(c, pa.string()) for c in cols[4:6]], pa.array(cols[6], pa.int64())], [x.split()[0] for x in FOUND.split(", ")])


def detect(docs: DataFrame) -> DataFrame:
    w, move = trained()
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(task("typedcom.llm.pii:found_in", w.tolist(), move.tolist()), FOUND)


def masked(text: str, spans: list[tuple[int, int, int]]) -> str:
    out, at = [], 0
    for s, e, y in spans:
        if s >= at:
            out += [text[at:s], f"[{KINDS[y].upper()}]"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def masked_in(batches, column: int, w: list, move: list):
    """Worker: the same rows with spans replaced by their kind."""
    w, move = np.array(w), np.array(move)
    for b in small(batches):
        texts = [None if t is None else masked(t, find(t, w, move)[1]) for t in b.column(column).to_pylist()]
        yield b.set_column(column, b.schema.field(column), pa.array(texts, b.schema.field(column).type))


def redact(docs: DataFrame) -> DataFrame:
    """The documents with every span of personal data replaced by its kind in brackets; null texts stay null."""
    w, move = trained()
    return docs.mapInArrow(task("typedcom.llm.pii:masked_in", docs.columns.index("text"), w.tolist(), move.tolist()), docs.schema)
