import hashlib
import random
import re

from pyspark.sql import types as T

from kdiff.llm.secrets import SecretScan

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("spans", T.StringType()), T.StructField("n_chars", T.LongType())])
PATTERNS = [
    ("assign", re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A), lambda m: len(m[2]) >= 6),
    ("access", re.compile(r"AKIA[A-Z0-9]+"), lambda m: len(m[0]) >= 20),
    ("hex", re.compile(r"[0-9a-f]+"), lambda m: len(m[0]) >= 24),
]


def base(text):
    found = [(m.start(), k, m.end()) for k, (_, p, ok) in enumerate(PATTERNS) for m in p.finditer(text or "") if ok(m)]
    text = ",".join(f"{PATTERNS[k][0]}:{a}:{b}" for a, k, b in sorted(found))
    return [sum(k == i for _, k, _ in found) for i in range(3)], hashlib.sha256(text.encode()).hexdigest(), text


def rows():
    rng = random.Random(4)
    parts = ["token: token = abcdefgh", "PassWord='hunter22'", "api_key=", "apiKey := x", "AKIA" + "B" * 16, "AKIAKIA123", "AKIAAKIA" + "9" * 14, "0" * 23, "f" * 24, "deadbeef" * 5, "é", "𝄞", " ", "\n", "secret\t=abcdef", "passwd\"  :  \"a.b.c.d", "toKen=a1b2c3d4e5f6a7b8c9d0e1f2", "ſecret=abcdefg", "the"]
    texts = ["".join(rng.choice(parts) + rng.choice(["", " "]) for _ in range(rng.randrange(30))) for _ in range(150)]
    return [(i, t, "clash", 0) for i, t in enumerate([None, "", *texts, "ab12" * 4000, "token=abcdef12 " * 300])]


def test_base_spans_against_brute_force(spark):
    data = rows()
    got = {r.doc_id: r for r in SecretScan(spark).report(spark.createDataFrame(data, SCHEMA)).collect()}
    assert len(got) == len(data)
    for i, text, *_ in data:
        counts, digest, listed = base(text)
        assert [got[i].n_assign, got[i].n_access, got[i].n_hex] == counts and got[i].base_sha256 == digest
        assert set(filter(None, listed.split(","))) <= set(got[i].spans.split(","))


def test_held_out_strings_are_told_apart(spark):
    rng = random.Random(9)
    word = lambda: rng.choice("orange winter candle bridge flower garden silver market kitchen mountain letter summer thinking".split())
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    secret = ["".join(rng.choice(letters) for _ in range(32)) for _ in range(200)]
    plain = ["_".join(word() for _ in range(4)) + str(rng.randrange(2000)) for _ in range(200)]
    data = [(i, f"so {t} end", "", 0) for i, t in enumerate(secret + plain)]
    got = {r.doc_id: r.n_random for r in SecretScan(spark).report(spark.createDataFrame(data, SCHEMA)).collect()}
    assert sum(got[i] for i in range(200)) >= 190 and sum(got[i] for i in range(200, 400)) <= 4


def test_redaction(spark):
    data = [(1, "a token=abcdef12 b AKIA" + "Q" * 16 + "é c", "x", 5), (2, None, None, None), (3, "plain", "", 5), (4, "f" * 30, "", 30), (5, "token=" + "f" * 30 + "!" + "e" * 24, "", 0)]
    got = {r.doc_id: r for r in SecretScan(spark).redacted(spark.createDataFrame(data, SCHEMA)).collect()}
    assert got[1].text == "a [secret] b [secret]é c" and got[1].n_chars == len(got[1].text) and got[1].spans == "x"
    assert got[2].text is None and got[3].text == "plain" and got[4].text == "[secret]" and got[5].text == "[secret]![secret]"


def test_empty_table(spark):
    assert SecretScan(spark).report(spark.createDataFrame([], SCHEMA)).collect() == []
