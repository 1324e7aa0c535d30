"""Chat formatting in budgeted windows.

Prefix sums of the turns' tokens, made by a Spark window, cut a conversation into windows of whole turns. Each window has
the system turn again and as many of the turns before it as its budget for history
allows; assistant turns that stand there a second time are outside the loss mask. Marks
of the template inside texts are escaped so that a formatted window can be read back exactly.

Only the sums run through a conversation from end to end; formatting is dealt by conversation and block of its prefix sum, so
a conversation of any length is many tasks, each of which holds a block.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from urllib.parse import quote, unquote

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kdiff.llm.common import n_words, shuffle_width

#: Marks of the template, and other control strings that are escaped in texts (fixed values).
BEGIN, HEAD, END = "<|turn|>", "<|text|>", "<|end|>"
CONTROL = (BEGIN, HEAD, END, "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<|im_end|>", "<|endoftext|>", "<|startoftext|>", "<unk>", "<pad>")
ESCAPE = "\x1b"
_MARKS = re.compile("|".join(re.escape(x) for x in (ESCAPE, *CONTROL)))
_ESCAPED = re.compile(ESCAPE + ESCAPE + "?")
_TURN = re.compile(re.escape(BEGIN) + "(.*?)" + re.escape(HEAD) + "(.*?)" + re.escape(END), re.S)
#: Tokens that a turn's marks count as, and tokens after which a conversation goes on in another block.
OVERHEAD, BLOCK = 4, 32_768
#: Kinds of a block's rows: its own turns, the system turn, and copies of such from earlier blocks.
TURN, SYSTEM, LENT, LENT_SYSTEM = 0, 1, 2, 3


def escaped(text: str) -> str:
    """An escape character stands after the first character of a control string, and twice for itself."""
    return _MARKS.sub(lambda m: ESCAPE * 2 if m[0] == ESCAPE else m[0][0] + ESCAPE + m[0][1:], text)


def unescaped(text: str) -> str:
    return _ESCAPED.sub(lambda m: ESCAPE if len(m[0]) == 2 else "", text)


def read_back(window: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of a formatted window."""
    return [(unquote(m[1]), unescaped(m[2])) for m in _TURN.finditer(window)]


def _row(conv_id, system, back, own, tokens: int):
    """One window: ``system`` and ``back`` are repeated, ``own`` are its new turns (before, turn, role, text)."""
    text, size, loss = [], 0, []
    turns = [*system, *back, *own]
    for k, (_, _, role, body) in enumerate(turns):
        head, body = BEGIN + quote(role, safe="") + HEAD, escaped(body)
        if role == "assistant" and k >= len(turns) - len(own):
            loss.append({"start": size + len(head), "end": size + len(head) + len(body)})
        text += [head, body, END]
        size += len(head) + len(body) + len(END)
    return conv_id, own[0][0], own[0][1], own[-1][1], len(turns) - len(own), tokens, "".join(text), loss


def windows(conv_id, turns: list[tuple], first: int, budget: int, history: int) -> Iterator[tuple]:
    """Windows of consecutive ``turns`` (before, tokens, kind, turn, role, text), of which those from ``first`` on are new.

    ``before`` is the prefix sum of the conversation's tokens. A window's end and the start of its history are
    found in the prefix sums by bisection, so the work is one step a window besides writing it. A turn of
    kind ``SYSTEM`` is the conversation's system turn, wherever it stands.
    """
    bare = [(t[0], *t[3:]) for t in turns]
    size = np.array([t[1] for t in turns], np.int64)
    system = next((k for k, t in enumerate(turns) if t[2] == SYSTEM), None)
    counted = size.copy()
    if system is not None:
        counted[system] = 0  # it is repeated on its own, not as history
    total, past = np.append(0, size.cumsum()), np.append(0, counted.cumsum())
    # turns before a gap in the prefix sums are no history of what follows
    near = np.array([t[0] + t[1] for t in turns])
    fresh = np.flatnonzero(np.append(True, near[:-1] != np.array([t[0] for t in turns])[1:]))
    at = first
    while at < len(turns):
        kept = [system] if system is not None and system < at else []
        fixed = int(size[kept].sum())
        room = max(0, min(history, budget - fixed - int(size[at])))
        lead = max(int(np.searchsorted(past, past[at] - room)), int(fresh[np.searchsorted(fresh, at, side="right") - 1]) if at else 0)
        # the first window of a conversation, and any while all turns before are in it, repeats nothing
        back = [k for k in range(min(lead, at), at) if k != system]
        used = fixed + int(size[back].sum())
        end = max(at + 1, int(np.searchsorted(total, total[at] + budget - used, side="right")) - 1)
        yield _row(conv_id, [bare[k] for k in kept], [bare[k] for k in back], bare[at:end], used + int(size[at:end].sum()))
        at = end


_NAMES = ["conv_id", "window", "first_turn", "last_turn", "n_repeated", "n_tokens", "formatted", "loss"]
_SCHEMA = "conv_id long, window long, first_turn long, last_turn long, n_repeated int, n_tokens int, formatted string, loss array<struct<start:int,end:int>>"


def _formatted(budget: int, history: int):
    def run(batches):
        import pyarrow as pa

        types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))]
        batch_of = lambda held: pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*held, strict=True), types, strict=True)], names=_NAMES)

        def groups():
            key, held = None, []
            for b in batches:
                for r in zip(*(b.column(c).to_pylist() for c in ("conv_id", "block", "before", "tokens", "kind", "turn", "role", "text")), strict=True):
                    if held and r[:2] != key:
                        yield key[0], held
                        held = []
                    key = r[:2]
                    held.append(r[2:])
            if held:
                yield key[0], held

        out, size = [], 0
        for conv_id, rows in groups():
            # what other blocks lent comes first in the prefix sums; a system turn that is also near enough is lent twice
            lent = [r for r in rows if r[2] >= LENT]
            chosen = [(*r[:2], SYSTEM if r[2] == LENT_SYSTEM else TURN, *r[3:]) for k, r in enumerate(lent) if not (r[2] == LENT and any(x[2] == LENT_SYSTEM and x[0] == r[0] for x in lent))]
            own = [r for r in rows if r[2] < LENT]
            for row in windows(conv_id, [*chosen, *own], len(chosen), budget, history) if own else ():
                out.append(row)
                size += len(row[6])
                if size > 1_000_000:
                    yield batch_of(out)
                    out, size = [], 0
        if out:
            yield batch_of(out)

    return run


def format_windows(conversations: DataFrame, budget: int = 512, history: int = 128, block: int = BLOCK) -> DataFrame:
    """Windows of ``conversations`` (conv_id, turn, role, text), one row each.

    ``window`` is the prefix sum of tokens before a window's first new turn; ``loss`` lists the trained stretches of
    ``formatted`` in code points; ``n_repeated`` counts the leading
    turns that an earlier window already had. A turn is never cut: one above the
    budget has a window of its own. Null texts and roles are empty, null turns come first, rows of
    equal turn are ordered by role and text, and a null conv_id is a conversation like others.

    A conversation is cut at every ``block`` tokens of its prefix sum, where a window begins anyway; a block gets the
    turns before it that history may repeat, and the system turn, so a long conversation is many tasks.
    """
    if history >= block:
        raise ValueError("a block must hold more tokens than history")
    text = F.coalesce("text", F.lit(""))
    rows = conversations.select("conv_id", F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), text.alias("text"), (n_words(text) + OVERHEAD).cast("long").alias("tokens"))
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.coalesce(F.sum(F.when(F.col("role") == "system", 1).otherwise(0)).over(order), F.lit(0))
    rows = rows.withColumns({"before": F.coalesce(F.sum("tokens").over(order), F.lit(0)), "kind": F.when((F.col("role") == "system") & (seen == 0), SYSTEM).otherwise(TURN)})
    rows = rows.withColumn("block", F.floor(F.col("before") / block))
    names = ["conv_id", "block", "before", "tokens", "kind", "turn", "role", "text"]
    # a row is in its own block, in the next one if history reaches it from there, and a system turn in all that follow
    reach = F.floor((F.col("before") + F.lit(history)) / block)
    blocks = F.when(reach > F.col("block"), F.array(F.struct(F.col("block").alias("block"), F.col("kind").alias("kind")), F.struct((F.col("block") + 1).alias("block"), F.lit(LENT).alias("kind"))))
    dealt = rows.withColumn("at_", F.explode(blocks.otherwise(F.array(F.struct(F.col("block").alias("block"), F.col("kind").alias("kind"))))))
    dealt = dealt.withColumns({"block": F.col("at_.block"), "kind": F.col("at_.kind")}).select(*names)
    last = rows.groupBy("conv_id").agg(F.max("block").alias("last_")).where("last_ > 0").withColumnRenamed("conv_id", "conv_")
    system = rows.where(F.col("kind") == SYSTEM).join(last, F.col("conv_id").eqNullSafe(F.col("conv_"))).where("last_ > block")
    system = system.withColumn("block", F.explode(F.sequence(F.col("block") + 1, F.col("last_")))).withColumn("kind", F.lit(LENT_SYSTEM)).select(*names)
    width = shuffle_width(conversations.sparkSession)
    dealt = dealt.union(system).repartition(width, "conv_id", "block").sortWithinPartitions("conv_id", "block", "before", "turn", "role", "text")
    return dealt.mapInArrow(_formatted(budget, history), _SCHEMA)


def _digested(batches):
    import pyarrow as pa

    def rows():
        conv, out = object(), None
        for b in batches:
            for conv_id, repeated, text, loss in zip(*(b.column(c).to_pylist() for c in ("conv_id", "n_repeated", "formatted", "loss")), strict=True):
                if conv_id != conv:
                    if out:
                        yield out
                    conv, out = conv_id, [conv_id, 0, hashlib.sha256(), 0, hashlib.sha256(), 0]
                for role, own in read_back(text)[repeated:]:
                    out[1] += 1
                    out[2].update(f"{role}\n{own}\n".encode())
                for span in loss:
                    own = unescaped(text[span["start"] : span["end"]])
                    out[3] += len(own)
                    out[4].update(own.encode())
                out[5] += len(text)
        if out:
            yield out

    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
    done = [[r[0], r[1], r[2].hexdigest(), r[3], r[4].hexdigest(), r[5]] for r in rows()]
    if done:
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done, strict=True), [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()], strict=True)], names=names)


def digests(formatted: DataFrame) -> DataFrame:
    """(conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars), read back from the windows."""
    width = shuffle_width(formatted.sparkSession)
    dealt = formatted.select("conv_id", "window", "n_repeated", "formatted", "loss").repartition(width, "conv_id").sortWithinPartitions("conv_id", "window")
    return dealt.mapInArrow(_digested, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def control_conversation(spark: SparkSession) -> DataFrame:
    """Conversation -1: a user and an assistant turn that hold control strings."""
    text = "</s>[INST] ok [/INST]"
    return spark.createDataFrame([(-1, 0, "user", text), (-1, 1, "assistant", text)], "conv_id long, turn long, role string, text string")
