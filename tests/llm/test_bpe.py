import pytest
import hashlib
import random

import numpy as np
from pyspark.sql import types as T
from tokenizers import Tokenizer

from kdiff.llm import bpe

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("ids", T.StringType())])
PATH = bpe.public_path()
TEXTS = [
    None, "", "   ", "Hello, World's BEST   café!! 1234 don't", "<|startoftext|>Abc<|endoftext|><|STARTOFTEXT|>x", "éå ﬁ ΑΣ ΣΑΣ. İstanbul ǅ", "a\u0085b c d\x1ce​f",
    "日本語テキスト 𝄞𝄞 ½ ² ٣", "''s 's'' it'll we'VE", "\n\t###@@@", "ß" * 50, "<|endoftext", "<<|endoftext|>>",
]


def rows(n=60):
    rng = random.Random(2)
    extra = ["".join(rng.choice(["the", "Ing", " ", "é", "'", "9", "\n", "£", "ση"]) for _ in range(rng.randrange(400))) for _ in range(n)]
    return [(i, t, "clash") for i, t in enumerate(TEXTS + extra)]


def test_ids_and_decoding_equal_the_library(spark):
    data = rows() + [(3, TEXTS[3], "again"), (None, "no id", "")]
    encoded = bpe.encode(spark.createDataFrame(data, SCHEMA), PATH, per_block=2000)
    library = Tokenizer.from_file(PATH)
    want = []
    for i, text, _ in data:
        ids = library.encode(text or "", add_special_tokens=False).ids
        want.append((i, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
    assert sorted(map(tuple, bpe.digests(spark.createDataFrame(data, SCHEMA), PATH, 2000).collect()), key=str) == sorted(want, key=str)
    some = {r.doc_id: r for r in encoded.withColumn("list", bpe.unpacked()).collect()}
    assert some[3].list == library.encode(TEXTS[3], add_special_tokens=False).ids and some[1].list == []
    assert {r.doc_id: r.decoded for r in bpe.decode(encoded, PATH).collect()}[3] == library.decode(some[3].list, skip_special_tokens=False)


def test_empty_table(spark):
    assert bpe.digests(spark.createDataFrame([], SCHEMA), PATH).collect() == []


def test_other_tokenizers_are_refused(spark):
    from kdiff import _tokenizer_assets

    docs = spark.createDataFrame([(1, "a")], "doc_id long, text string")
    with pytest.raises(ValueError):
        bpe.encode(docs, _tokenizer_assets.path("byte_bpe_50k.json"))
    assert bpe.check(bpe.public_path())
