"""Queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

from importlib.util import find_spec

from kdiff.llm import bpe, chat, oracles
from kdiff.llm.common import table
from kdiff.llm.embeddings import GridJoin
from kdiff.llm.licenses import LicenseScan
from kdiff.llm.mixing import Mixture, default_domain
from kdiff.llm.ngram_join import NgramJoin
from kdiff.llm.quality import QualityRules
from kdiff.llm.secrets import SecretScan
from kdiff.llm.substrings import SubstringDedup
from kdiff.llm.urls import UrlFilter


#: Target weights of the registered mixture: (level, name) to a weight beside its siblings.
MIX_WEIGHTS = {("domain", "books"): 2.0, ("domain", "code"): 0.5, ("lang", "en"): 2.0, ("source", "src0"): 0.5}


def op1_license_scan(spark, sf_dir):
    return LicenseScan().found(table(spark, sf_dir, "documents"))


def op5_mixing(spark, sf_dir):
    return Mixture(table(spark, sf_dir, "documents"), default_domain(), MIX_WEIGHTS).chosen("doc_id", "lang", "source")


def op10_url_filter(spark, sf_dir):
    return UrlFilter(spark).judged(table(spark, sf_dir, "pages"))


def op2_secret_scan(spark, sf_dir):
    return SecretScan(spark).report(table(spark, sf_dir, "documents"))


def op3_quality_rules(spark, sf_dir):
    return QualityRules(table(spark, sf_dir, "documents")).judged("doc_id").select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "log_perplexity")


def op4_ngram_jaccard_join(spark, sf_dir):
    return NgramJoin(table(spark, sf_dir, "documents"), n=3, num=90, den=100).classes()


def op6_chat_format(spark, sf_dir):
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    return chat.digests(chat.format_windows(turns.unionByName(chat.control_conversation(spark))))


def op7_bpe(spark, sf_dir):
    return bpe.digests(table(spark, sf_dir, "documents"), bpe.public_path())


def op8_substring_dedup(spark, sf_dir):
    return SubstringDedup(table(spark, sf_dir, "documents")).passages()


def op9_embedding_grid_join(spark, sf_dir):
    return GridJoin(table(spark, sf_dir, "embeddings")).classes()


QUERIES = {
    "op1_license_scan": op1_license_scan,
    "op2_secret_scan": op2_secret_scan,
    "op3_quality_rules": op3_quality_rules,
    "op4_ngram_jaccard_join": op4_ngram_jaccard_join,
    "op5_mixing": op5_mixing,
    "op6_chat_format": op6_chat_format,
    "op7_bpe": op7_bpe,
    "op8_substring_dedup": op8_substring_dedup,
    "op9_embedding_grid_join": op9_embedding_grid_join,
    "op10_url_filter": op10_url_filter,
}
if find_spec("corpus_pipeline"):  # it stands beside the package, which is of use without it
    import corpus_pipeline

    QUERIES["pipeline"] = corpus_pipeline.run
#: Trained models and tokenizers have no SQL; those queries are tested against brute force and held-out data.
ORACLES: dict[str, str] = {
    "op1_license_scan": oracles.license_scan(),
    "op4_ngram_jaccard_join": oracles.ngram_join(3, 90),
    "op5_mixing": oracles.mixing(MIX_WEIGHTS),
}
