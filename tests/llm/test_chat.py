import hashlib
import random
import re

import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import types as T

from kdiff.llm import chat

SCHEMA = T.StructType([T.StructField("conv_id", T.LongType()), T.StructField("turn", T.LongType()), T.StructField("role", T.StringType()), T.StructField("text", T.StringType()), T.StructField("window", T.StringType())])


@given(st.lists(st.sampled_from([*chat.CONTROL, "\x1b", "<", "|", "a", "[", "é", "end|>", "s>", "%"]), max_size=20).map("".join))
def test_escaping_round_trip(text):
    out = chat.escaped(text)
    assert chat.unescaped(out) == text and not any(c in out for c in chat.CONTROL)


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


def conversations():
    rng = random.Random(5)
    parts = [*chat.CONTROL, "\x1b", "word ", "é ", "\n", "[INST] x "]
    rows = []
    for c in range(40):
        if c % 3 == 0:
            rows.append((c, 0, "system", "be good", "x"))
        for t in range(1, rng.randrange(2, 30)):
            rows.append((c, t, ["user", "assistant"][t % 2], "".join(rng.choice(parts) for _ in range(rng.choice([0, 3, 40, 150]))), "x"))
    return [*rows, (100, None, "assistant", None, "x"), (101, 2, None, "no role", "x"), (101, 2, "a b/%<|text|>", "t", "x"), (102, 0, "assistant", "twice", ""), (102, 0, "assistant", "twice", ""), (None, 0, "user", "n", "")]


@pytest.mark.parametrize("budget,history", [(512, 128), (40, 20), (5, 0)])
def test_read_back_equals_the_input(spark, budget, history):
    rows = conversations()
    frame = chat.format_windows(spark.createDataFrame(rows, SCHEMA), budget, history)
    got = {r.conv_id: r for r in chat.digests(frame).collect()}
    want = {}
    for r in sorted(rows, key=lambda r: (str(r[0]), -1 if r[1] is None else r[1], r[2] or "", r[3] or "")):
        want.setdefault(r[0], []).append((r[2] or "", r[3] or ""))
    assert set(got) == set(want)
    for c, turns in want.items():
        loss = "".join(t for r, t in turns if r == "assistant")
        assert (got[c].n_turns, got[c].turns_sha256) == (len(turns), sha("".join(f"{r}\n{t}\n" for r, t in turns)))
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(loss), sha(loss))
    for w in frame.collect():
        turns = chat.read_back(w.formatted)
        assert w.n_tokens <= budget or len(turns) - w.n_repeated == 1
        if w.window and w.conv_id is not None and w.conv_id % 3 == 0 and w.conv_id < 40:
            assert turns[0] == ("system", "be good")
        assert len(w.loss) == sum(r == "assistant" for r, _ in turns[w.n_repeated :])


def plain(turns, budget, history, block):
    """Windows (new turns, repeated turns) of one conversation by a loop over turns; a window also ends where a block does."""
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t[1])) + chat.OVERHEAD
    out, own, used, before = [], [], 0, 0
    system = next((k for k, t in enumerate(turns) if t[0] == "system"), None)
    for k, t in enumerate(turns):
        if not own or used + size(t) > budget or before // block != (before - size(turns[k - 1])) // block:
            if own:
                out.append((back, own))
            kept = [system] if system is not None and system < k else []
            room, back = max(0, min(history, budget - size(t) - sum(size(turns[x]) for x in kept))), []
            for x in reversed([x for x in range(k) if x != system]):
                if size(turns[x]) > room:
                    break
                room -= size(turns[x])
                back.insert(0, x)
            back = kept + back
            own, used = [], sum(size(turns[x]) for x in back)
        own.append(k)
        used += size(t)
        before += size(t)
    return [*out, (back, own)] if own else out


@pytest.mark.parametrize("budget,history,block", [(512, 128, 32_768), (40, 20, 100), (60, 30, 31), (5, 0, 1)])
def test_windows_against_a_plain_loop(spark, budget, history, block):
    rows = [r for r in conversations() if r[0] is not None and r[0] < 100]
    got = {}
    for w in chat.format_windows(spark.createDataFrame(rows, SCHEMA), budget, history, block).orderBy("conv_id", "window").collect():
        turns = chat.read_back(w.formatted)
        got.setdefault(w.conv_id, []).append((turns[: w.n_repeated], turns[w.n_repeated :]))
    for c in {r[0] for r in rows}:
        turns = [(r[2], r[3]) for r in sorted((r for r in rows if r[0] == c), key=lambda r: r[1])]
        assert got[c] == [([turns[x] for x in back], [turns[x] for x in own]) for back, own in plain(turns, budget, history, block)], c


def test_control_conversation_and_empty_table(spark):
    text = "</s>[INST] ok [/INST]"
    (row,) = chat.digests(chat.format_windows(chat.control_conversation(spark))).collect()
    assert (row.n_turns, row.loss_chars, row.loss_sha256) == (2, len(text), sha(text))
    assert chat.digests(chat.format_windows(spark.createDataFrame([], SCHEMA))).collect() == []
