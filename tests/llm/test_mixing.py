import hashlib
import random
import re
from collections import defaultdict

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kdiff.llm import mixing

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("weight", T.DoubleType())])


def water(children, budget):
    """children: name -> (weight, supply); the level found by trying each node in order of need."""
    live = {k: v for k, v in children.items() if v[0] > 0}
    out = {k: 0.0 for k in children}
    while live:
        level = budget / sum(w for w, _ in live.values())
        full = {k for k, (w, s) in live.items() if s <= level * w + 1e-9}
        if not full:
            return out | {k: level * w for k, (w, _) in live.items()}
        for k in full:
            out[k] = live.pop(k)[1]
            budget -= out[k]
    return out


def brute(rows, domain, weights, budget, epochs, seed):
    leaves = defaultdict(list)
    for i, text, lang, source, _ in rows:
        n = max(1, len(re.findall(r"[^\x20\x09-\x0D]+", text or "")))
        leaves[domain(source), lang or "", source or ""].append((i, n))
    cap = {k: epochs * sum(n for _, n in v) for k, v in leaves.items()}
    w = lambda level, name: weights.get((level, name), 1.0)
    whole = lambda x: int(x + 1e-6)
    out = []
    d = water({k: (w("domain", k), sum(c for x, c in cap.items() if x[0] == k)) for k in {x[0] for x in cap}}, budget)
    for dom in d:
        m = water({k: (w("lang", k), sum(c for x, c in cap.items() if x[:2] == (dom, k))) for k in {x[1] for x in cap if x[0] == dom}}, whole(d[dom]))
        for lang in m:
            s = water({x[2]: (w("source", x[2]), c) for x, c in cap.items() if x[:2] == (dom, lang)}, whole(m[lang]))
            for source, own in s.items():
                docs, left, epoch = leaves[dom, lang, source], whole(own), 0
                supply = sum(n for _, n in docs)
                while left > 0:
                    at = lambda i, e=epoch: int(hashlib.md5(f"{seed}|{e}|{i}".encode()).hexdigest()[:12], 16)
                    for i, n in docs if left >= supply else sorted(docs, key=lambda x: (at(x[0]), x[0], x[1])):
                        if left <= 0:
                            break
                        out.append((i, epoch, min(n, left)))
                        left -= n
                    epoch += 1
    return sorted(out)


@pytest.mark.parametrize("budget,per,few", [(None, 3, 100), (500, 2000, 0), (40_000, 5, 100), (0, 5, 100)])
def test_against_brute_force(spark, monkeypatch, budget, per, few):
    monkeypatch.setattr(mixing, "BROADCAST_LEAVES", few)
    monkeypatch.setattr(mixing, "PER_BUCKET", per)
    rng = random.Random(8)
    rows = [(i, " ".join("w" for _ in range(rng.choice([0, 1, 5, 40]))) or None, rng.choice(["en", "en", "fr", None]), rng.choice(["src0", "src0", "src1", "src6", "src7", None]), 1.0) for i in range(200)]
    rows += [rows[3], rows[3]]
    weights = {("domain", "web"): 3.0, ("lang", "fr"): 0.25, ("source", "src6"): 0.0, ("domain", "other"): 0.5}
    mix = mixing.Mixture(spark.createDataFrame(rows, SCHEMA), mixing.default_domain(), weights, budget, epochs=3, seed="s")
    got = sorted((r.doc_id, r.epoch, r.taken) for r in mix.chosen("doc_id").collect())
    total = sum(max(1, len((t or "").split())) for _, t, *_ in rows)
    name = lambda s: "other" if s is None else ("web", "books", "code", "talk")[int(s[3:]) % 4]
    assert got == brute(rows, name, weights, total if budget is None else budget, 3, "s")


def test_empty_table(spark):
    mix = mixing.Mixture(spark.createDataFrame([], SCHEMA), F.lit("d"))
    assert mix.chosen("doc_id").collect() == []


def test_all_columns_are_kept_whatever_their_names(spark):
    rows = [(i, "a b c", "en", "src1", 1.0, 7, "x", 3, 4) for i in range(6)]
    names = ["doc_id", "text", "lang", "source", "leaf", "n_tokens", "domain", "epoch", "taken"]
    docs = spark.createDataFrame(rows, names)
    out = mixing.Mixture(docs, F.lit("d"), budget=9).documents()
    assert out.columns == names and out.count() == 3 and {r.n_tokens for r in out.collect()} == {7}
