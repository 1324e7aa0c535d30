"""The registered queries on a whole small scale of the test tables, against plain Python."""

import hashlib
from pathlib import Path

import numpy as np
import pytest
from brute import jaccard_components
from test_embeddings import brute as brute_links
from test_quality import base as base_counts
from test_secrets import base as base_secrets
from test_urls import expected as expected_url
from tokenizers import Tokenizer

from kdiff.llm import bpe, registry

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not Path(SF).exists(), reason="test tables are not here")


def run(spark, name):
    return registry.QUERIES[name](spark, SF).collect()


@pytest.fixture(scope="module")
def documents(spark):
    return {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}


def test_secrets(spark, documents):
    got = {r.doc_id: r for r in run(spark, "op2_secret_scan")}
    assert set(got) == set(documents)
    for i, text in documents.items():
        counts, digest, listed = base_secrets(text)
        assert [got[i].n_assign, got[i].n_access, got[i].n_hex] == counts and got[i].base_sha256 == digest
        assert set(filter(None, listed.split(","))) <= set(got[i].spans.split(","))


def test_quality(spark, documents):
    got = {r.doc_id: r for r in run(spark, "op3_quality_rules")}
    for i, text in documents.items():
        assert (got[i].n_words, got[i].word_chars, got[i].n_symbols, got[i].n_dup_lines, got[i].n_repeat_words, got[i].base_failed) == base_counts(text)
        assert not (got[i].base_failed and got[i].kept)
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    good = [got[i] for i, q in labels.items() if q == 1 and not got[i].base_failed]
    assert sum(r.kept for r in good) >= 0.95 * len(good)


def test_ngram_join(spark, documents):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in run(spark, "op4_ngram_jaccard_join")}
    assert got == jaccard_components(list(documents.items()), 3, 90, 100)


def test_chat(spark):
    got = {r.conv_id: r for r in run(spark, "op6_chat_format")}
    turns = {}
    for r in spark.read.parquet(f"{SF}/conversations.parquet").orderBy("conv_id", "turn").collect():
        turns.setdefault(r.conv_id, []).append((r.role, r.text or ""))
    turns[-1] = [("user", "</s>[INST] ok [/INST]"), ("assistant", "</s>[INST] ok [/INST]")]
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    assert set(got) == set(turns)
    for c, rows in turns.items():
        loss = "".join(t for r, t in rows if r == "assistant")
        assert (got[c].n_turns, got[c].turns_sha256, got[c].loss_chars, got[c].loss_sha256) == (len(rows), sha("".join(f"{r}\n{t}\n" for r, t in rows)), len(loss), sha(loss))


def test_bpe(spark, documents):
    library = Tokenizer.from_file(bpe.public_path())
    got = {r.doc_id: r for r in run(spark, "op7_bpe")}
    for i, text in documents.items():
        ids = library.encode(text or "", add_special_tokens=False).ids
        assert (got[i].n_tokens, got[i].ids_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
        assert got[i].decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_embeddings(spark):
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet(f"{SF}/embeddings.parquet").collect()]
    assert sorted(map(tuple, run(spark, "op9_embedding_grid_join"))) == brute_links(rows)


def test_urls(spark):
    got = {r.page_id: r for r in run(spark, "op10_url_filter")}
    for r in spark.read.parquet(f"{SF}/pages.parquet").select("page_id", "url").collect():
        host, path, rule, verdict = expected_url(r.url)
        assert (got[r.page_id].host, got[r.page_id].path, got[r.page_id].rule) == (host, path, rule)
        assert verdict is None or got[r.page_id].verdict == verdict
