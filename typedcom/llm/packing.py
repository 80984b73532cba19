"""Best-fit packing of documents into fixed-length sequences, decided on the histogram of piece lengths.

Tokens are counted in workers, one row per piece.  A length is at most the capacity, so how many
pieces of each length there are fits in `capacity` numbers however large the corpus is.  On that
histogram the driver matches pieces above a third of the capacity, at most two to a sequence, the
largest with the largest partner that still fits; smaller ones then go, longest first, to the
smallest gap that holds them.  Steps move whole runs of equal pieces at once, so the plan has a few
rows per length.  Each piece finds its place by its rank among pieces of its length, and those ranks
come from a distributed prefix sum over hash buckets, never from one task per length.

Nulls: a null text packs as an empty one (only the end id); null doc_ids stay.  Repeated rows are
packed each.  An empty table gives an empty result.
"""

from __future__ import annotations

import re
import struct
import zlib
from bisect import bisect_left, insort
from collections import defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.durable import cut
from ..plans.remote import task
from .common import small

CAPACITY = 2048
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
#: Chunks and letter runs whose ids a worker remembers, the first it meets; others are encoded each time.
MEMO = 200_000
BUCKET_ROWS = 2_000

_tokenizer: dict[str, dict[bytes, bytes]] = {}
#: The tokenizer file's own pre-token pattern.
PRE_TOKENS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Texts of these characters are already in normal form C and have one-to-one lower case.
PLAIN = re.compile("[!-~À-ÿ]+")
#: Bytes of which a run at a chunk's end is one pre-token; without `<`, as that may begin a control string.
MARKS = bytes(c for c in range(33, 127) if not chr(c).isalnum() and c != ord("<"))


def _visible_bytes() -> dict[int, str]:
    """Byte-level alphabet: printable Latin-1 bytes stand for themselves, the others for characters from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    byte = {b: chr(b) for b in own} | {b: chr(256 + k) for k, b in enumerate(b for b in range(256) if b not in own)}
    return {c: "".join(byte[b] for b in chr(c).encode()) for c in range(256)}


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from typedcom import _tokenizer_assets

    return _tokenizer_assets.path(name)


class _Memo(dict):
    """What `make` gives for a key, kept for the first MEMO keys."""

    def __init__(self, make):
        self.make = make

    def __missing__(self, key):
        out = self.make(key)
        if len(self) < MEMO:
            self[key] = out
        return out


def _encoder(name: str):
    """Ids of chunks between white space, by chunk."""
    if name not in _tokenizer:
        import regex
        from tokenizers import Tokenizer

        whole = Tokenizer.from_file(tokenizer_path(name))
        model, split, visible = whole.model, regex.compile(PRE_TOKENS).findall, _visible_bytes()

        def packed(ids: list[int]) -> bytes:
            return struct.pack(f"<{len(ids)}I", *ids)

        def run(p: str) -> bytes:
            return packed([t.id for t in model.tokenize(p if p.isascii() else p.translate(visible))])

        runs = _Memo(run)

        def chunk(w: bytes) -> bytes:
            body = w.rstrip(MARKS)
            s = body.decode("utf-8", "replace")
            if body.isalpha() or s.isalpha() and PLAIN.fullmatch(s):  # letters, or letters and a run of marks
                return runs[s.lower()] if len(body) == len(w) else runs[s.lower()] + runs[w[len(body) :].decode()]
            s = w.decode("utf-8", "replace")
            if "<|" in s or not PLAIN.fullmatch(s):
                return packed(whole.encode(s, add_special_tokens=False).ids)
            return b"".join([runs[p] for p in split(s.lower())])

        _tokenizer.clear()
        _tokenizer[name] = _Memo(chunk)
    return _tokenizer[name]


def encode_bytes(texts: list[bytes | None], name: str) -> list[bytes]:
    """Little-endian 32-bit ids of each text.

    This tokenizer's pre-tokenizer never joins across white space, so a text's ids are those of
    its chunks between white space, and a chunk met before is looked up.  A new chunk of plain
    characters is split as the pre-tokenizer would, so that only its new letter runs need merges,
    and without a pattern if it has only letters and then marks; any other chunk goes through the
    whole tokenizer.
    """
    of = _encoder(name).__getitem__
    return [b"".join(map(of, (text or b"").split())) for text in texts]


def pieces_of(batches, name: str, capacity: int):
    """Worker: a row for each piece of each document of the batches."""
    step = 4 * capacity
    for batch in small(batches):
        ids, texts = batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist()
        cols: list[list] = [[], [], [], [], []]
        for at in range(0, len(ids), 64):
            for doc, raw in zip(ids[at : at + 64], encode_bytes(texts[at : at + 64], name), strict=True):
                raw += b"\0\0\0\0"
                for k, begin in enumerate(range(0, len(raw), step)):
                    part = raw[begin : begin + step]
                    for c, v in zip(cols, (doc, k, begin // 4, len(part) // 4, zlib.crc32(part)), strict=True):
                        c.append(v)
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32"])


def plan_sequences(count: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int, int]]:
    """Rows (length, first rank, end rank, first sequence, pieces of it per sequence, offset)."""
    left, used = {n: c for n, c in count.items() if c}, defaultdict(int)
    plan, gaps, order, fresh = [], defaultdict(list), [], 0

    def put(length: int, n: int, seq: int, per: int, offset: int) -> None:
        plan.append((length, used[length], used[length] + n, seq, per, offset))
        used[length] += n
        left[length] -= n

    def gap(size: int, seq: int, n: int) -> None:
        if size and n:
            if not gaps[size]:
                insort(order, size)
            gaps[size].append((seq, n))

    large = sorted(n for n in left if 3 * n > capacity)
    for length in reversed(large):
        at = len(large) - 1
        while left[length]:
            at = min(at, bisect_left(large, min(capacity - length, length) + 1) - 1)
            while at >= 0 and (not left[large[at]] or large[at] == length and left[length] < 2):
                at -= 1
            if at < 0:
                n = left[length]
                put(length, n, fresh, 1, 0)
                gap(capacity - length, fresh, n)
            elif large[at] == length:
                n = left[length] // 2
                put(length, 2 * n, fresh, 2, 0)
                gap(capacity - 2 * length, fresh, n)
            else:
                n = min(left[length], left[large[at]])
                put(length, n, fresh, 1, 0)
                put(large[at], n, fresh, 1, length)
                gap(capacity - length - large[at], fresh, n)
            fresh += n
    for length in sorted((n for n in left if 3 * n <= capacity), reverse=True):
        while left[length]:
            at = bisect_left(order, length)
            if at == len(order):
                per = capacity // length
                n = -(-left[length] // per)
                gap(capacity, fresh, n)
                fresh += n
                at = bisect_left(order, length)
            room = order[at]
            seq, n = gaps[room].pop()
            if not gaps[room]:
                order.pop(at)
            per = room // length
            if left[length] < per:
                per, some = left[length], 1
            else:
                some = min(n, left[length] // per)
            put(length, some * per, seq, per, capacity - room)
            gap(room - per * length, seq, some)
            gap(room, seq + some, n - some)
    return plan


def ranked(pieces: DataFrame, n: int) -> DataFrame:
    """Adds rank, from 0, among the pieces of a length: totals of hash buckets, then a row number in each bucket."""
    b = max(1, -(-n // BUCKET_ROWS))
    p = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(b)))
    before = p.groupBy("length", "bucket").agg(F.count(F.lit(1)).alias("n"))
    before = before.select("length", "bucket", (F.sum("n").over(Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")).alias("before"))
    inside = F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32"))
    return p.withColumn("inside", inside).join(before, ["length", "bucket"]).withColumn("rank", F.col("before") + F.col("inside") - 1)


def pack(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = "word_bpe_49k.json") -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    spark = docs.sparkSession
    pieces = cut(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(task("typedcom.llm.packing:pieces_of", tokenizer, capacity), PIECES), "pieces")
    count = {r[0]: r[1] for r in pieces.groupBy("length").count().collect()}  # at most `capacity` rows
    plan = plan_sequences(count, capacity)
    places = spark.createDataFrame(plan or [(0, 0, 0, 0, 1, 0)], "length long, low long, high long, seq long, per long, at long")
    place = F.col("rank") - F.col("low")
    return (
        ranked(pieces, sum(count.values())).join(F.broadcast(places), "length").where("rank >= low and rank < high")  # a few rows per length, so at most some times `capacity`
        .select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("seq") + F.floor(place / F.col("per"))).cast("long").alias("sequence_id"), (F.col("at") + F.pmod(place, F.col("per")) * F.col("length")).cast("long").alias("offset"))
    )
