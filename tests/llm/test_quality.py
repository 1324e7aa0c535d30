import math
import random
from collections import Counter
from pathlib import Path

import numpy as np
import pytest
from brute import WORDS
from pyspark.sql import types as T

from kdiff.llm import quality
from kdiff.llm.quality import QualityRules

SF = "/root/testdata/sf0.1"

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("kept", T.StringType())])


def base(text):
    words = WORDS.findall(text or "")
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    marked = {i + k for i, w in enumerate(windows) if windows.count(w) > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if WORDS.search(x)]
    n = len(words)
    return n, sum(map(len, words)), sum((text or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(marked), n < 50 or 100 * len(marked) > 50 * n


def test_base_counts_against_brute_force(spark):
    rng = random.Random(3)
    rows = []
    for i in range(120):
        vocab = [rng.choice(["a", "bé", "x|y", "ß#", "𝄞𝄞", "w%d" % j]) for j in range(rng.choice([3, 20, 400]))]
        sep = ["\n", " ", " ", " ", "\t", "\n\n", "  "]
        text = "".join(rng.choice(vocab) + rng.choice(sep) for _ in range(rng.choice([0, 1, 2, 3, 60, 200])))
        rows.append((i, text, rng.choice(["en", "fr", None]), "clash"))
    rows += [(200, None, "en", None), (201, "", None, None), (202, "\n\n \t", "en", None), (203, "a b\na b\n\na b", "en", None), (203, "a b\na b\n\na b", "en", None)]
    got = QualityRules(spark.createDataFrame(rows, SCHEMA)).judged("doc_id")
    assert sorted((r[0], *r[1:6], r["base_failed"]) for r in got.collect()) == sorted((i, *base(t)) for i, t, *_ in rows)


def test_bands_reject_other_text_and_keep_plain_text(spark):
    rng = random.Random(5)
    syllables = ["ta", "ri", "on", "el", "ba", "su", "mi", "ko"]
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.choice([1, 2, 3])))
    plain = [(i, " ".join(word() for _ in range(120)), "en", "x") for i in range(150)]
    noise = [(1000 + i, " ".join("".join(rng.choice("qzxjvw0123456789#$%") for _ in range(6)) for _ in range(100)), "en", "x") for i in range(3)]
    docs = spark.createDataFrame(plain + noise, SCHEMA)
    rules = QualityRules(docs)
    kept = rules.kept()
    assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == {i for i, *_ in plain}


def test_empty_table(spark):
    rules = QualityRules(spark.createDataFrame([], SCHEMA))
    assert rules.judged("doc_id").collect() == [] and rules.kept().collect() == []


def discounts(counts):
    n = [sum(c == i for c in counts) for i in (1, 2, 3, 4)]
    if not all(n):
        return [0, 0.5, 0.75, 0.9]
    y = n[0] / (n[0] + 2 * n[1])
    return [0, *(min(max(i - (i + 1) * y * n[i] / n[i - 1], 0.05), i - 0.05) for i in (1, 2, 3))]


def word_pairs(texts):
    """Mean negative log probability of each text's words, from plain counts of pairs."""
    lines = [[w.lower() for w in WORDS.findall(t)] for t in texts]
    pairs = Counter(p for x in lines for p in zip([None, *x], x, strict=False))
    before, total, taken, cut = Counter(w for _, w in pairs), Counter(), Counter(), discounts(pairs.values())
    for (v, _), c in pairs.items():
        total[v] += c
        taken[v] += cut[min(c, 3)]
    low = discounts(before.values())
    spare = sum(low[min(c, 3)] for c in before.values()) / len(pairs)
    word = {w: (c - low[min(c, 3)]) / len(pairs) + spare / (len(before) + 1) for w, c in before.items()}
    p = {(v, w): (c - cut[min(c, 3)] + taken[v] * word[w]) / total[v] for (v, w), c in pairs.items()}
    return [sum(-math.log(p[x]) for x in zip([None, *x], x, strict=False)) / max(len(x), 1) for x in lines]


@pytest.mark.parametrize("frequent", [False, True])
def test_model_against_brute_force(spark, monkeypatch, frequent):
    rng = random.Random(11)
    vocab = [rng.choice("abcdefgh") + rng.choice("äëïß") + str(i) for i in range(400)]
    texts = [" ".join(vocab[min(int(rng.expovariate(0.02)), 399)] for _ in range(rng.randrange(150))) for _ in range(160)]
    rows = [(i, t, rng.choice(["en", "fr", "", None]), "x") for i, t in enumerate(texts)]
    if frequent:
        raw = " ".join(vocab[:40]).encode()
        monkeypatch.setattr(quality, "_frequent", lambda _: np.sort(quality._pairs(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))[2]))
    got = {r.doc_id: r.log_perplexity for r in QualityRules(spark.createDataFrame(rows, SCHEMA).repartition(5)).judged("doc_id").collect()}
    for lang in ("en", "fr", "", None):
        own = [r for r in rows if r[2] == lang]
        assert [got[r[0]] for r in own] == pytest.approx(word_pairs([r[1] for r in own]), abs=1e-4)


def test_words_in_meaningless_order_are_less_likely(spark):
    """What the corpus says about order counts: the same words, shuffled, are told from prose."""
    rng = random.Random(2)
    after = {f"w{i}": [f"w{rng.randrange(300)}" for _ in range(4)] for i in range(300)}

    def prose():
        words = ["w%d" % rng.randrange(300)]
        while len(words) < 100:
            words.append(rng.choice(after[words[-1]]))
        return words

    plain = [prose() for _ in range(200)]
    mixed = [rng.sample(x, len(x)) for x in (prose() for _ in range(5))]
    docs = spark.createDataFrame([(i, " ".join(x), "en", "x") for i, x in enumerate(plain + mixed)], SCHEMA)
    assert {r.doc_id for r in QualityRules(docs).kept().collect()} == set(range(200))


@pytest.mark.skipif(not Path(SF).exists(), reason="test tables are not here")
def test_labelled_junk_goes_and_good_text_stays(spark):
    """Of the labelled documents that the base rules let pass."""
    labels = spark.read.parquet(f"{SF}/labels.parquet").select("doc_id", "quality")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = QualityRules(docs).judged("doc_id", "text").join(labels, "doc_id").where("not base_failed").collect()
    share = lambda some: sum(r.kept for r in some) / len(some)
    junk = [r for r in rows if r.quality == 0]
    good = [r for r in rows if r.quality == 1]
    assert share(good) >= 0.94
    between, rest = [r for r in junk if " | " in r.text], [r for r in junk if " | " not in r.text]
    assert share(between) <= 0.2 and share(rest) <= 0.2


def test_every_language_has_its_own_model_and_band(spark):
    """Seventy languages of different words: clean text of the smallest stays, and other languages' text in it goes."""
    rng = random.Random(8)
    words = {n: ["".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(60)] for n in range(70)}
    text = lambda n: " ".join(rng.choice(words[n]) for _ in range(80))
    tongues = [*(f"l{n}" for n in range(68)), "", None]
    rows = [(1000 * n + i, text(n), tongues[n], "x") for n in range(70) for i in range(10 if n >= 64 else 14)]
    odd = [(100_000 + n, text((n + 1) % 70), tongues[n], "x") for n in range(64, 70)]
    rules = QualityRules(spark.createDataFrame(rows + odd, SCHEMA))
    assert {r.doc_id for r in rules.kept().collect()} == {r[0] for r in rows}
    assert set(rules.bands) == set(tongues)
