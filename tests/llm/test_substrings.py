import random

import numpy as np
from pyspark.sql import types as T

from kdiff.llm import substrings

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("seq", T.StringType())])


def text_chunks(text):
    raw = np.frombuffer(text.encode(), np.uint8)
    c = substrings.chunks(raw, np.array([0, len(raw)]))
    return [text[a:b] for a, b in zip(c["start"], c["end"], strict=True)]


def words(rng, n):
    return [rng.choice(["la", "über", "thing", "nd"]) + str(rng.randrange(3000)) for _ in range(n)]


def test_chunks_resist_insertions():
    rng = random.Random(1)
    base = words(rng, 400)
    a, b = text_chunks(" ".join(base)), text_chunks(" ".join(base[:200] + ["new", "words"] + base[200:]))
    assert " ".join(a).split() == base
    assert len(set(a) & set(b)) >= 0.9 * len(a)
    assert all(len(x.split()) <= substrings.MOST for x in a)


def test_slices_do_not_change_chunks():
    rng = random.Random(2)
    texts = [" ".join(words(rng, rng.randrange(200))) for _ in range(20)]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    c = substrings.chunks(raw, np.cumsum([0, *(len(t.encode()) for t in texts)]))
    got = [[] for _ in texts]
    for d, a, b in zip(c["doc"], c["start"], c["end"], strict=True):
        got[d].append(texts[d][a:b])
    assert got == [text_chunks(t) for t in texts]


def test_planted_passages_are_found_and_clean_documents_left(spark):
    rng = random.Random(3)
    passages = [words(rng, 55) for _ in range(10)]
    rows, planted = [], {}
    for i in range(120):
        body = words(rng, 150)
        if i % 4 == 0:
            p = passages[(i // 4) % 10]
            at = rng.randrange(150)
            body[at:at] = p
            planted[i] = " ".join(p)
        rows.append((i, " ".join(body), "clash"))
    own = words(rng, 40)
    rows += [(500, " ".join(own * 3), ""), (501, None, ""), (502, "", ""), (None, rows[0][1], ""), (4, rows[4][1], "")]
    dedup = substrings.SubstringDedup(spark.createDataFrame(rows, SCHEMA))
    got = {r.doc_id: r for r in dedup.passages().collect()}
    assert set(got) == set(planted)
    texts = {i: t for i, t, _ in rows if i is not None}
    for i, p in planted.items():
        for span in got[i].spans.split(","):
            a, b = map(int, span.split(":"))
            assert texts[i][a:b] in p
        assert (got[i].n_removed_words == 0) == (i < 40) and (got[i].first_doc_ids == [] if i < 40 else i % 40 in got[i].first_doc_ids)
    clean = {r.doc_id: r for r in dedup.deduplicated().collect() if r.doc_id is not None}
    assert clean[1].text == texts[1] and clean[0].text == texts[0] and clean[500].text == texts[500]
    assert len(clean[80].text.split()) == 205 - got[80].n_removed_words


def test_against_brute_force(spark):
    rng = random.Random(6)
    shared = [words(rng, 70) for _ in range(5)]
    rows = [(i, " ".join(words(rng, rng.randrange(60)) + rng.choice(shared)[: rng.randrange(10, 70)] + words(rng, 30)), "") for i in range(60)]
    chunked = {i: text_chunks(t) for i, t, _ in rows}
    where = {}
    for i, c in chunked.items():
        for x in c:
            where.setdefault(tuple(x.split()), set()).add(i)
    want = {}
    for i, c in chunked.items():
        run, total = 0, 0
        for x in [*c, None]:
            if x and len(where[tuple(x.split())]) > 1:
                run += len(x.split())
            else:
                total, run = total + (run if run >= substrings.PASSAGE else 0), 0
        if total:
            want[i] = total
    got = {r.doc_id: r.n_repeat_words for r in substrings.SubstringDedup(spark.createDataFrame(rows, SCHEMA)).passages().collect()}
    assert got == want and want


def test_only_runs_go_and_each_row_by_its_own_text(spark):
    rng = random.Random(7)
    phrases = [words(rng, 14) for _ in range(20)]
    scattered = [" ".join(" ".join(words(rng, 25) + p) for p in phrases) for _ in range(2)]
    passage, other = words(rng, 60), " ".join(words(rng, 60))
    rows = [(1, scattered[0], ""), (2, scattered[1], ""), (3, " ".join(words(rng, 30) + passage), ""), (4, " ".join(words(rng, 30) + passage + ["é"] * 3), "x"), (4, other, "y"), (5, None, "z"), (None, " ".join(passage), "")]
    dedup = substrings.SubstringDedup(spark.createDataFrame(rows, SCHEMA))
    got = sorted(map(tuple, dedup.deduplicated().collect()), key=str)
    left = [r for r in got if r[0] == 4 and r[2] == "x"][0][1]
    assert sorted((r for r in got if r[2] != "x"), key=str) == sorted((r for r in rows if r[2] != "x"), key=str)
    assert left.startswith(rows[3][1][:100]) and left.endswith("é é é") and len(left.split()) < 33 + 16


def test_empty_table(spark):
    dedup = substrings.SubstringDedup(spark.createDataFrame([], SCHEMA))
    assert dedup.passages().collect() == [] and dedup.deduplicated().collect() == []
