import hashlib
import random

import numpy as np
from pyspark.sql import types as T
from tokenizers import Tokenizer

import corpus_pipeline
from kdiff.llm import bpe

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])


def documents():
    rng = random.Random(7)
    syllables = ["ta", "ri", "on", "el", "ba", "su", "mi", "ko", "len", "dor"]
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.choice([1, 2, 3])))
    rows = []
    for i in range(120):
        words = [word() for _ in range(rng.randrange(60, 160))]
        if i % 10 == 3:
            words[5] = "token=" + hashlib.md5(str(i).encode()).hexdigest()
        rows.append((i, " ".join(words), "en", f"src{i % 8}"))
    rows += [(200 + k, rows[k][1], "en", "src1") for k in (4, 8)]  # exact copies
    near = rows[12][1].split()
    near[30] = "changed"
    rows += [(300, " ".join(near), "en", "src2"), (400, "too short", "en", "src0"), (401, None, None, None), (402, "", "en", "src0")]
    return [(i, t, lang, s, len(t or "")) for i, t, lang, s in rows]


def test_stages_take_effect(spark, tmp_path):
    data = documents()
    spark.createDataFrame(data, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    docs, seen = spark.read.parquet(f"{tmp_path}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, str(tmp_path)).write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        seen[name] = docs.collect()
    ids = {name: {r.doc_id for r in rows} for name, rows in seen.items()}
    assert ids["quality"] == {r[0] for r in data} - {400, 401, 402}
    assert ids["near_duplicates"] == set(range(120))
    assert ids["secrets"] == set(range(120)) and sum("[secret]" in r.text for r in seen["secrets"]) == 12
    assert all(r.n_chars == len(r.text) for r in seen["secrets"]) and not any("token=" in r.text for r in seen["secrets"])
    for name in ("quality", "near_duplicates", "secrets", "mix"):
        assert seen[name][0].__fields__ == ["doc_id", "text", "lang", "source", "n_chars"]
    texts = {r.doc_id: r.text for r in seen["secrets"]}
    library = Tokenizer.from_file(bpe.public_path())
    assert len(seen["bpe"]) == len(seen["mix"]) and all(texts[r.doc_id] == r.text for r in seen["mix"])
    assert all(np.frombuffer(r.ids, "<u4").tolist() == library.encode(texts[r.doc_id], add_special_tokens=False).ids for r in seen["bpe"])
    assert sorted(tuple(r) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()) == sorted(tuple(r) for r in seen["bpe"])
