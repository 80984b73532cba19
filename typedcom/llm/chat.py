"""Chat formatting into budgeted windows, in DataFrame operations only.

The turns of a conversation, in order of turn (ties by role, then text), are cut into windows at turn boundaries:
running sums of turn tokens, a new one from each cut, say how many turns fit in the budget beside the
leading system turn.  Sums run over numbers only, in blocks of BLOCK turns, and a window takes slices of
the turns, so work grows with the turns and what the history repeats.
Each later window repeats the system turn and as many of the last turns before it as fit in the
history budget; what is repeated carries no loss, so each assistant turn is a target once.  A turn
longer than the budget has a window of its own.

A turn is written <|turn|>role, newline, text, <|end|>, newline.  Inside roles and texts ~ becomes
~0, a < or [ that begins a control string becomes ~1 or ~2, and a newline in a role ~3; reading
back undoes this, so any text survives.  Nulls: a null text or role is empty; rows of a null
conv_id form one conversation; a null turn comes first.  Repeated rows are turns each.  An empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import word_count

BUDGET, HISTORY, MARKUP, BLOCK = 512, 96, 4, 256
TURN, END = "<|turn|>", "<|end|>\n"
#: Where control strings of common chat templates begin.
ANGLE, SQUARE = r"<(?=\||/?s>|</?SYS>)", r"\[(?=/?INST\])"


def escaped(text: Column, role: bool = False) -> Column:
    out = F.regexp_replace(F.regexp_replace(F.replace(text, F.lit("~"), F.lit("~0")), ANGLE, "~1"), SQUARE, "~2")
    return F.replace(out, F.lit("\n"), F.lit("~3")) if role else out


def unescaped(text: Column) -> Column:
    for code, plain in (("~1", "<"), ("~2", "["), ("~3", "\n"), ("~0", "~")):
        text = F.replace(text, F.lit(code), F.lit(plain))
    return text


def windows(chats: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    """One row per window: conv_id, window, first_turn, n_context (leading turns that only repeat), formatted, loss (array of start, end in code points)."""
    t = chats.select("conv_id", "turn", F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    t = t.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    # 1: what each turn looks like and how many tokens it has
    t = t.select("conv_id", F.transform("turns", lambda x: F.struct(x["role"].alias("role"), F.concat(F.lit(TURN), escaped(x["role"], True), F.lit("\n"), escaped(x["text"])).alias("out"), F.length(escaped(x["role"], True)).alias("role_n"), (word_count(x["text"]) + MARKUP).alias("tokens"))).alias("turns"))
    t = t.withColumn("head", F.when(F.col("turns")[0]["role"] == "system", 1).otherwise(0))
    room = F.greatest(F.lit(1).cast("long"), F.lit(budget) - F.when(F.col("head") == 1, F.col("turns")[0]["tokens"]).otherwise(F.lit(0).cast("long")))
    t = t.withColumn("tokens", F.transform("turns", lambda x: x["tokens"])).withColumn("room", room).withColumn("n", F.size("turns"))
    # 2: the first turn of each window; a block's starts are a list of their own, so that none is copied for each turn
    def turn(a, i):
        total = F.when(i == F.col("head"), F.lit(0).cast("long")).otherwise(a["used"]) + F.get("tokens", i)
        full = (i > F.col("head")) & (total > F.col("room"))
        return F.when(i < F.col("head"), a).otherwise(F.struct(F.when(full, F.get("tokens", i)).otherwise(total).alias("used"), F.when(full, F.concat(a["own"], F.array(i))).otherwise(a["own"]).alias("own")))

    def part(a, k):
        some = F.sequence(k * BLOCK, F.least(F.col("n"), (k + 1) * BLOCK) - 1)
        own = F.aggregate(some, F.struct(a["used"].alias("used"), F.array().cast("array<int>").alias("own")), turn)
        return F.struct(own["used"].alias("used"), F.concat(a["lists"], F.array(own["own"])).alias("lists"))

    blocks = F.sequence(F.lit(0), F.floor((F.col("n") - 1) / BLOCK).cast("int"))
    starts = F.aggregate(blocks, F.struct(F.lit(0).cast("long").alias("used"), F.array().cast("array<array<int>>").alias("lists")), part)
    t = t.withColumn("starts", F.concat(F.array(F.col("head")), F.flatten(starts["lists"])))
    # 3: each window's turns, and before a later window the system turn and limited history, of at most history / MARKUP turns
    def window(first, k):
        later = k > 0
        begin, end = F.when(later, first).otherwise(0), F.coalesce(F.get("starts", k + 1), F.col("n"))
        low = F.greatest(F.col("head"), first - history // MARKUP)
        back = F.reverse(F.slice("tokens", low + 1, F.greatest(F.lit(0), first - low)))
        past = F.aggregate(back, F.struct(F.lit(0).cast("long").alias("sum"), F.lit(0).alias("n")), lambda a, x: F.struct((a["sum"] + x).alias("sum"), (a["n"] + F.when(a["sum"] + x <= history, 1).otherwise(0)).alias("n")))["n"]
        context = F.concat(F.slice("turns", F.lit(1), F.when(later, F.col("head")).otherwise(0)), F.slice("turns", F.when(later, first - past).otherwise(0) + 1, F.when(later, past).otherwise(0)))
        return F.struct(k.alias("window"), begin.alias("first_turn"), context.alias("context"), F.slice("turns", begin + 1, end - begin).alias("own"))

    w = t.select("conv_id", F.explode(F.transform("starts", window)).alias("w")).select("conv_id", "w.*")
    # 4: the text, and where in it the loss lies
    written = lambda turns: F.concat_ws("", F.transform(turns, lambda x: F.concat(x["out"], F.lit(END))))
    w = w.withColumn("before", written("context"))
    skip, tail = len(TURN) + 1, len(END)
    step = lambda a, x: F.struct((a["at"] + F.length(x["out"]) + tail).alias("at"), F.when(x["role"] == "assistant", F.concat(a["loss"], F.array(F.struct((a["at"] + skip + x["role_n"]).alias("start"), (a["at"] + F.length(x["out"])).alias("end"))))).otherwise(a["loss"]).alias("loss"))
    zero = F.struct(F.length("before").alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("loss"))
    return w.select("conv_id", "window", "first_turn", F.size("context").alias("n_context"), F.concat("before", written("own")).alias("formatted"), F.aggregate("own", zero, step)["loss"].alias("loss"))


def read_back(out: DataFrame) -> DataFrame:
    """What the windows say: conv_id, turns (array of role, text), loss_text (array), formatted_chars."""
    parts = F.slice(F.split("formatted", r"<\|turn\|>"), F.col("n_context") + 2, 1_000_000_000)
    def turn(x):
        cutoff = F.instr(x, "\n")
        return F.struct(unescaped(F.substring(x, F.lit(1), cutoff - 1)).alias("role"), unescaped(F.substring(x, cutoff + 1, F.length(x) - cutoff - len(END))).alias("text"))
    loss = F.transform("loss", lambda s: unescaped(F.substring(F.col("formatted"), s["start"] + 1, s["end"] - s["start"])))
    w = out.select("conv_id", "window", F.length("formatted").alias("n"), F.transform(parts, turn).alias("turns"), loss.alias("targets"))
    w = w.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("window", "turns", "targets"))).alias("w"), F.sum("n").cast("long").alias("formatted_chars"))
    return w.select("conv_id", F.flatten(F.transform("w", lambda x: x["turns"])).alias("turns"), F.flatten(F.transform("w", lambda x: x["targets"])).alias("loss_text"), "formatted_chars")


def digests(chats: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    r = read_back(windows(chats, budget, history))
    said, loss = F.concat_ws("", F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n")))), F.concat_ws("", "loss_text")
    return r.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"), F.length(loss).cast("long").alias("loss_chars"), F.sha2(loss, 256).alias("loss_sha256"), "formatted_chars")


WORDS = "coalesce(len(regexp_extract_all({0}, '[^ \\t\\n\\x0B\\f\\r]+')), 0)"
ADDED = "(length({0}) + length({0}) - length(replace({0}, '~', '')) + len(regexp_extract_all({0}, '<(\\||/?s>|</?SYS>)')) + len(regexp_extract_all({0}, '\\[/?INST\\]')))"
SQL = f"""
WITH RECURSIVE t AS (SELECT conv_id::BIGINT AS conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT * FROM (VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]'))),
o AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text) - 1 AS i, {WORDS.format("text")} + {MARKUP} AS tok,
  {len(TURN) + len(END) + 1} + {ADDED.format("role")} + length(role) - length(replace(role, chr(10), '')) + {ADDED.format("text")} AS chars FROM t),
h AS (SELECT conv_id, max(CASE WHEN i = 0 AND role = 'system' THEN 1 ELSE 0 END) AS head, max(CASE WHEN i = 0 AND role = 'system' THEN tok ELSE 0 END) AS sys_tok, max(CASE WHEN i = 0 AND role = 'system' THEN chars ELSE 0 END) AS sys_chars FROM o GROUP BY 1),
p AS (SELECT o.*, h.head, greatest(1, {BUDGET} - h.sys_tok) AS room, h.sys_chars FROM o JOIN h USING (conv_id)),
w(conv_id, i, first, used) AS (SELECT conv_id, i, i, tok FROM p WHERE i = head
  UNION ALL SELECT p.conv_id, p.i, CASE WHEN w.used + p.tok > p.room THEN p.i ELSE w.first END, CASE WHEN w.used + p.tok > p.room THEN p.tok ELSE w.used + p.tok END FROM w JOIN p ON p.conv_id = w.conv_id AND p.i = w.i + 1),
s AS (SELECT DISTINCT w.conv_id, w.first, p.head, p.sys_chars FROM w JOIN p USING (conv_id, i) WHERE w.first > p.head),
c AS (SELECT s.conv_id, s.first, s.sys_chars, p.chars, sum(p.tok) OVER (PARTITION BY s.conv_id, s.first ORDER BY p.i DESC) AS back FROM s LEFT JOIN p ON p.conv_id = s.conv_id AND p.i < s.first AND p.i >= s.head),
r AS (SELECT conv_id, sum(past) AS n FROM (SELECT conv_id, first, any_value(sys_chars) + coalesce(sum(chars) FILTER (back <= {HISTORY}), 0) AS past FROM c GROUP BY 1, 2) GROUP BY 1)
SELECT o.conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) AS turns_sha256,
  length(coalesce(string_agg(text, '' ORDER BY i) FILTER (role = 'assistant'), ''))::BIGINT AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (role = 'assistant'), '')) AS loss_sha256,
  (sum(chars) + coalesce(any_value(r.n), 0))::BIGINT AS formatted_chars
FROM o LEFT JOIN r USING (conv_id) GROUP BY o.conv_id
"""
