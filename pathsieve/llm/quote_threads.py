"""Chat formatting by linking quotations to the messages they quote.

A line's quote level is the number of ``>`` signs it begins with. Runs of lines of one level are passages; a passage,
each of its paragraphs (runs of non-blank lines) and each of its lines are normalised (case folded, white space collapsed)
and hashed, so that whole, partial and re-wrapped quotations meet what they quote. The same is done with what a message
itself says. The original of a hash is the earliest message of the conversation that says it, so each hash has one
row however often it is repeated, and quotes meet originals by one equality join. A message answers the earlier
message from which most of its shallowest linked quotation is taken (by characters, a line or paragraph inside a linked larger unit not
counted again; the later message on a tie). ``n_linked`` counts all linked units.

Every message comes back without its quotes and without the line that introduces them, with the turn it
answers, the turn that began its thread, and the turns from there to itself (``reply_path``). Ordered by conv_id and reply_path
(``ordered``) a conversation reads in reply order: an answer stands behind its parent and behind the earlier answers to it with all that
they led to. Messages without a linked quotation begin a thread. A path is as long as its chain of answers is deep.

Null or empty texts give empty messages; null conversation ids form one conversation; a null turn is never an
original or an answer. Repeated rows come back each; an empty table gives no rows; further columns are ignored. No step
gathers a conversation or a repeated line in one task.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from pathsieve.scratch import Scratch
from pathsieve.session import ship

_LEVEL = re.compile(r"\s*((?:>[ \t]*)+)(.*)", re.S)
_INTRO = re.compile(r"\b(wrote|writes|said|says|schrieb|écrit|escribió)\s*:\s*$", re.I)
UNIT = "struct<hash:binary,chars:int>"
QUOTE = "struct<level:int,passage:int,paragraph:int,grain:int,hash:binary,chars:int>"
PARSED = f"own string, says array<{UNIT}>, quotes array<{QUOTE}>, n_quotes int"


def _hash(text: str) -> tuple[bytes, int]:
    plain = " ".join(text.casefold().split())
    return hashlib.blake2b(plain.encode("utf-8", "replace"), digest_size=16).digest(), len(plain)


def _units(lines: list[str]) -> list[tuple[int, int, bytes, int]]:
    """(paragraph, grain, hash, characters) of the passage (grain 0), its paragraphs (1) and their lines (2); none twice."""
    paragraphs = [list(run) for full, run in groupby(lines, lambda x: bool(x.strip())) if full]
    said = [x for run in paragraphs for x in run]
    units = [(-1, 0, *_hash("\n".join(said)))] if said else []
    for k, run in enumerate(paragraphs):
        if len(paragraphs) > 1:
            units.append((k, 1, *_hash("\n".join(run))))
        if len(run) > 1:
            units += [(k, 2, *_hash(x)) for x in run]
    return units


def parse(text: str | None) -> dict:
    """own text, hashes of what it says, hashes of what it quotes by level, number of quoted passages."""
    own: list[str] = []
    quotes: dict[tuple[int, bytes], dict] = {}
    run: list[str] = []
    level = n = 0

    def close() -> None:
        nonlocal n
        if level and run:
            n += 1
            for paragraph, grain, h, c in _units(run):
                quotes.setdefault((level, h), {"level": level, "passage": n, "paragraph": paragraph, "grain": grain, "hash": h, "chars": c})
        run.clear()

    for line in (text or "").split("\n"):
        m = _LEVEL.match(line)
        at = m[1].count(">") if m else 0
        if at != level:
            if not level:
                while own and not own[-1].strip():
                    own.pop()
                if own and _INTRO.search(own[-1]):
                    own.pop()
            close()
            level = at
        if at:
            run.append(m[2])
        else:
            own.append(line)
    close()
    while own and not own[-1].strip():
        own.pop()
    while own and not own[0].strip():
        own.pop(0)
    says = dict.fromkeys((h, c) for _, _, h, c in _units(own))
    return {"own": "\n".join(own), "says": [{"hash": h, "chars": c} for h, c in says], "quotes": list(quotes.values()), "n_quotes": n}


def _parsed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    unit = pa.struct([("hash", pa.binary()), ("chars", pa.int32())])
    quote = pa.struct([*((k, pa.int32()) for k in ("level", "passage", "paragraph", "grain")), ("hash", pa.binary()), ("chars", pa.int32())])
    kinds = {"own": pa.string(), "says": pa.list_(unit), "quotes": pa.list_(quote), "n_quotes": pa.int32()}
    for batch in batches:
        got = [parse(t) for t in batch.column(3).to_pylist()]
        yield pa.RecordBatch.from_arrays(
            [*batch.columns[:3], *(pa.array([g[k] for g in got], kind) for k, kind in kinds.items())], ["conv_id", "turn", "role", *kinds]
        )


def link(messages: DataFrame) -> DataFrame:
    """Per row of ``messages``: conv_id, turn, role, text, parent_turn, thread_turn, reply_path, n_quotes, n_linked."""
    scratch = Scratch(ship(messages.sparkSession), "threads")
    cols = messages.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.col("role").cast("string"), F.col("text").cast("string"))
    parsed = scratch.keep(cols.mapInArrow(_parsed, f"conv_id long, turn long, role string, {PARSED}"))
    # A null conversation id is one conversation: keys are compared with the null replaced and its flag beside it.
    conv = F.struct(F.col("conv_id").isNull().alias("none"), F.coalesce("conv_id", F.lit(0)).alias("id"))
    keyed = parsed.withColumn("conv", conv)
    asked = keyed.where("n_quotes > 0 AND turn IS NOT NULL").select("conv", "turn", F.explode("quotes").alias("q")).select("conv", "turn", "q.*").distinct()
    said = keyed.where("turn IS NOT NULL").select("conv", "turn", F.explode("says").alias("s")).select("conv", "turn", F.col("s.hash").alias("hash"))
    first = said.groupBy("conv", "hash").agg(F.min("turn").alias("origin"))
    met = asked.join(first.hint("merge"), ["conv", "hash"]).where("origin < turn")
    # A window is one message's passage, which was one row before: what a linked larger unit holds adds no characters.
    least = lambda *inner: F.min("grain").over(Window.partitionBy("conv", "turn", "level", "passage", *inner))
    met = met.withColumn("top", F.when(least() == 0, 0).otherwise(least("paragraph")))
    chars = F.sum(F.when(F.col("grain") == F.col("top"), F.col("chars")).otherwise(0))
    votes = met.groupBy("conv", "turn", "level", "origin").agg(chars.alias("chars"), F.count(F.lit(1)).alias("n"))
    chosen = votes.groupBy("conv", "turn").agg(
        F.max(F.struct((-F.col("level")).alias("near"), "chars", "origin"))["origin"].alias("parent_turn"), F.sum("n").alias("n_linked")
    )
    chosen = scratch.keep(chosen)
    answers = chosen.join(_upwards(chosen.select("conv", "turn", "parent_turn"), scratch), ["conv", "turn"])
    out = keyed.join(answers.hint("merge"), ["conv", "turn"], "left")
    return out.select(
        "conv_id", "turn", "role", F.col("own").alias("text"), "parent_turn", F.coalesce("thread_turn", "turn").alias("thread_turn"),
        F.coalesce("reply_path", F.array("turn")).alias("reply_path"), "n_quotes", F.coalesce("n_linked", F.lit(0)).cast("long").alias("n_linked"),
    )


def _upwards(answers: DataFrame, scratch: Scratch) -> DataFrame:
    """conv, turn, thread_turn, reply_path of every answer; each round doubles the part of its way up that a row knows."""
    now = scratch.keep(answers.select("conv", "turn", F.col("parent_turn").alias("up"), F.array("turn").alias("tail")))
    while True:
        above = now.select("conv", F.col("turn").alias("up"), F.col("up").alias("next"), F.col("tail").alias("head"))
        met = now.join(above.hint("merge"), ["conv", "up"], "left")
        now = scratch.keep(met.select(
            "conv", "turn", F.coalesce("next", "up").alias("up"), F.when(F.col("next").isNotNull(), F.concat("head", "tail")).otherwise(F.col("tail")).alias("tail"),
            F.col("next").isNotNull().alias("moved")))
        if not now.where("moved").take(1):
            return now.select("conv", "turn", F.col("up").alias("thread_turn"), F.concat(F.array("up"), "tail").alias("reply_path"))
        now = now.drop("moved")


def ordered(linked: DataFrame) -> DataFrame:
    """The messages of ``link`` in reply order, conversation by conversation; partitions are ranges, so none is gathered."""
    return linked.orderBy("conv_id", "reply_path", "turn")
