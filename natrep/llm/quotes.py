"""Quotation linking: replies are tied to the messages they quote, and conversations are rebuilt without the quotes.

A line's quote level is the number of '>' signs that begin it (blanks between them do not count). A passage is a run of
lines of one level up to an empty line; it is normalised (signs stripped, lower case, white space collapsed) and hashed.
Passages of level 0 are a message's own words; those of level 1 and more are looked up among the own passages (and own
single lines): first in earlier messages of the same conversation, where the latest wins, else in all other conversations
(conv_id is a name, not a time), where the first message by (conv_id, turn) wins. A passage that is found nowhere as a whole
is looked up by its lines and pairs of consecutive lines, and linked to the message to which most of them lead. A message replies to the earlier message of its conversation that holds
most of its level-1 passages (ties: the later one). Threads follow those replies; a message that quotes nothing continues
its conversation in turn order.

The lookup inside a conversation is an as-of window over (conversation, hash), not a join, so a passage repeated without
end makes no pairs; the global lookup joins with one row per hash, pre-aggregated. Threads come from pointer doubling, in a
number of rounds logarithmic in the depth, each cut by checkpoint(). Hashed passages are written once (they are read
twice), texts never.

Defined results: null conv_id or turn: the row is dropped, having no place in a conversation; null or empty text: an empty
body without quotes; a repeated (conv_id, turn): each row is kept and linked alike; columns other than conv_id, turn, role and
text are ignored; an empty table gives no rows. Texts of any length are parsed in one pass.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from natrep.session import checkpoint_dir

_MARK = re.compile(r"^(?:[ \t]?>)+")
_INTRO = re.compile(r"^\s*(?:on\b.*\bwrote|.*\bschrieb|.*\bescribió|.*\ba écrit)\s*:\s*$", re.IGNORECASE)


def normalise(passage: str) -> str:
    return " ".join(passage.split()).lower()


def _hash(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode("utf-8", "replace"), digest_size=8).digest(), "little", signed=True)


def parse(text: str | None) -> tuple[str, list[tuple[int, str]]]:
    """(the text without quotes, [(level, passage)]); a line that introduces a quote belongs to the quote."""
    text = text or ""
    if ">" not in text:
        runs = [[]]
        for line in text.split("\n"):
            if line.strip():
                runs[-1].append(line)
            elif runs[-1]:
                runs.append([])
        return re.sub(r"\n{3,}", "\n\n", text).strip(), [(0, "\n".join(r)) for r in runs if r]
    lines = []
    for line in text.split("\n"):
        mark = _MARK.match(line)
        lines.append((mark.group().count(">"), line[mark.end() :].strip()) if mark else (0, line))
    after, follows = 0, [0] * len(lines)  # level of the next line that is not empty
    for i in range(len(lines) - 1, -1, -1):
        follows[i] = after
        level, line = lines[i]
        after = level if level or line.strip() else after
    body: list[str] = []
    passages: list[tuple[int | None, list[str]]] = []
    for (level, line), below in zip(lines, follows, strict=True):
        introduces = not level and below > 0 and _INTRO.match(line) is not None
        if not level and not introduces:
            body.append(line)
        if introduces or not line.strip():
            passages.append((None, []))
        elif passages and passages[-1][0] == level:
            passages[-1][1].append(line)
        else:
            passages.append((level, [line]))
    return re.sub(r"\n{3,}", "\n\n", "\n".join(body)).strip(), [(level, "\n".join(p)) for level, p in passages if level is not None]


def _units(passage: str) -> set[str]:
    """Normalised forms under which a passage is found: the whole, its lines, and its pairs of consecutive lines."""
    lines = [x for x in map(normalise, passage.split("\n")) if x]
    return {normalise(passage), *lines, *map(" ".join, zip(lines, lines[1:], strict=False))} - {""}


def _hashed(passages: list[tuple[int, str]]) -> list[dict]:
    """Level, hash of the quoted passage (null for own words) and hash of a form, once each."""
    own = {(0, None, _hash(u)) for level, p in passages if not level for u in _units(p)}
    quoted = {(level, _hash(normalise(p)), _hash(u)) for level, p in passages if level for u in _units(p)}
    return [{"level": a, "passage": b, "hash": c} for a, b, c in (*sorted(own, key=lambda x: x[2]), *sorted(quoted))]


def parsed(messages: DataFrame) -> DataFrame:
    """conv_id, turn, role, body, units: array of (level, passage, hash)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("level", pa.int32()), ("passage", pa.int64()), ("hash", pa.int64())]))
        for batch in batches:
            bodies, units = [], []
            for text in batch.column("text").to_pylist():
                body, passages = parse(text)
                bodies.append(body)
                units.append(_hashed(passages))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("conv_id", "turn", "role")), pa.array(bodies, pa.string()), pa.array(units, kind)], names=["conv_id", "turn", "role", "body", "units"])

    own = messages.where(F.col("conv_id").isNotNull() & F.col("turn").isNotNull())
    return own.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text")).mapInArrow(
        run, "conv_id long, turn long, role string, body string, units array<struct<level:int,passage:long,hash:long>>"
    )


def links(messages: DataFrame) -> DataFrame:
    """conv_id, turn, level, passage, to_conv, to_turn: every quoted passage whose original is known."""
    checkpoint_dir(messages.sparkSession)
    units = messages.select("conv_id", "turn", F.explode("units").alias("u")).select("conv_id", "turn", "u.level", "u.passage", "u.hash").distinct().checkpoint()
    own = F.when(F.col("level") == 0, F.col("turn"))
    earlier = Window.partitionBy("conv_id", "hash").orderBy("turn").rangeBetween(Window.unboundedPreceding, -1)
    near = units.withColumn("near", F.max(own).over(earlier)).where(F.col("level") > 0)
    # The first holders of two conversations, so that one of them is another than the quote's.
    holders = units.where(F.col("level") == 0).groupBy("hash", "conv_id").agg(F.min("turn").alias("turn"))
    two = holders.withColumn("nth", F.row_number().over(Window.partitionBy("hash").orderBy("conv_id"))).where("nth <= 2")
    first = two.groupBy("hash").agg(*(F.min(F.when(F.col("nth") == n, F.struct("conv_id", "turn"))).alias(c) for n, c in ((1, "first"), (2, "second"))))
    wide = near.join(first, "hash", "left").withColumn("far", F.when(F.col("first.conv_id") != F.col("conv_id"), F.col("first")).otherwise(F.col("second")))
    here = F.col("near").isNotNull()
    to = wide.select("conv_id", "turn", "level", "passage", "hash", F.when(here, F.col("conv_id")).otherwise(F.col("far.conv_id")).alias("to_conv"), F.coalesce("near", "far.turn").alias("to_turn")).where("to_turn IS NOT NULL")
    # The whole passage decides, else most forms; then the own conversation, where the later message wins, else the first.
    votes = to.groupBy("conv_id", "turn", "level", "passage", "to_conv", "to_turn").agg(F.max(F.col("hash") == F.col("passage")).alias("whole"), F.count("*").alias("n"))
    same = F.col("to_conv") == F.col("conv_id")
    order = F.struct("whole", "n", same.alias("same"), F.when(same, F.col("to_turn")).otherwise(F.bitwise_not("to_conv")).alias("rank"), "to_conv", "to_turn")
    best = votes.groupBy("conv_id", "turn", "level", "passage").agg(F.max(order).alias("best"))
    return best.select("conv_id", "turn", "level", "passage", "best.to_conv", "best.to_turn")


def replies(found: DataFrame) -> DataFrame:
    """conv_id, turn, reply_to: at most one row a message."""
    same = found.where((F.col("level") == 1) & (F.col("to_conv") == F.col("conv_id")))
    votes = same.groupBy("conv_id", "turn", "to_turn").agg(F.count("*").alias("n"))
    return votes.groupBy("conv_id", "turn").agg(F.max(F.struct("n", "to_turn")).alias("best")).select("conv_id", "turn", F.col("best.to_turn").alias("reply_to"))


def threads(parents: DataFrame) -> DataFrame:
    """conv_id, turn, thread (turn of the first message), depth, for the messages that reply to one."""
    checkpoint_dir(parents.sparkSession)
    state = parents.select("conv_id", "turn", F.col("reply_to").alias("up"), F.lit(1).cast("long").alias("depth")).checkpoint()
    while True:
        over = state.select("conv_id", F.col("turn").alias("up"), F.col("up").alias("next"), F.col("depth").alias("more"))
        step = state.join(over, ["conv_id", "up"], "left")
        state = step.select("conv_id", "turn", F.coalesce("next", "up").alias("up"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth"), F.col("next").isNotNull().alias("went")).checkpoint()
        if state.where("went").isEmpty():
            return state.select("conv_id", "turn", F.col("up").alias("thread"), "depth")


def link_quotes(messages: DataFrame) -> DataFrame:
    """One row a message, in which (conv_id, thread, turn) is the reply order.

    conv_id, turn, role, body, n_quotes, n_linked, reply_to (turn, null if none), thread, depth, cross_conv and cross_turn
    (the first original outside the conversation, null if none).
    """
    base = parsed(messages)
    quotes = F.size(F.filter("units", lambda u: u["hash"] == u["passage"]))
    per_message = links(base)
    linked = per_message.groupBy("conv_id", "turn").agg(F.count("*").alias("n_linked"), F.min(F.when(F.col("to_conv") != F.col("conv_id"), F.struct("to_conv", "to_turn"))).alias("cross"))
    parents = replies(per_message)
    threaded = parents.join(threads(parents), ["conv_id", "turn"])
    out = base.select("conv_id", "turn", "role", "body", quotes.alias("n_quotes")).join(linked, ["conv_id", "turn"], "left").join(threaded, ["conv_id", "turn"], "left")
    return out.select(
        "conv_id", "turn", "role", "body", "n_quotes", F.coalesce("n_linked", F.lit(0)).alias("n_linked"), "reply_to", F.coalesce("thread", "turn").alias("thread"), F.coalesce("depth", F.lit(0)).alias("depth"),
        F.col("cross.to_conv").alias("cross_conv"), F.col("cross.to_turn").alias("cross_turn"),
    )
