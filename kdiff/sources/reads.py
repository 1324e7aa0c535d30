"""Simulated reads: stretches of sequences with a number of edits, all chosen by hashes and so reproducible."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def draw(*parts) -> Column:
    """A number below 2**28 from a digest of the parts; the same in any engine with MD5."""
    text = F.concat_ws("|", *(p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 7), 16, 10).cast("bigint")


def simulate_reads(corpus: DataFrame, n_reads: int, length: int, errors: int, seed: int = 1, letters: str = "acgt", indels: int = 2) -> DataFrame:
    """(pattern_id, x, doc_id, start, edits): at most ``n_reads`` reads of ``corpus(doc_id, seq)``, one from each of the documents drawn.

    A read copies ``length`` symbols from ``start`` (1-based); each of ``errors`` edits replaces, or in
    ``indels`` of 4 cases inserts or deletes, one symbol, so the truth is within ``errors`` of the read.
    """
    # the least draws come first: a bounded sort, whatever the size of the corpus
    long = corpus.where(F.length("seq") >= length)
    chosen = long.select("doc_id", "seq", draw(seed, "doc", F.col("doc_id")).alias("o")).orderBy("o", "doc_id").limit(n_reads)
    start = draw(seed, "start", F.col("doc_id")) % (F.length("seq") - length + 1) + 1
    reads = chosen.select("doc_id", start.alias("start"), F.substring("seq", start.cast("int"), F.lit(length)).alias("x"))

    def edit(x: Column, e: Column) -> Column:
        at = (e["at"] % F.length(x) + 1).cast("int")
        before, after = F.substring(x, F.lit(1), at - 1), F.substring(x, at + 1, F.length(x))
        letter = F.substring(F.lit(letters), e["letter"], F.lit(1))
        inserted, deleted = (e["kind"] == 0) & F.lit(indels > 0), (e["kind"] == 1) & F.lit(indels > 1)
        return F.when(inserted, F.concat(before, letter, F.substring(x, at, F.lit(1)), after)).when(deleted, F.concat(before, after)).otherwise(F.concat(before, letter, after))

    def drawn(i: int) -> Column:
        letter = (draw(seed, "letter", i, F.col("doc_id")) % len(letters) + 1).cast("int")
        return F.struct(draw(seed, "at", i, F.col("doc_id")).alias("at"), (draw(seed, "kind", i, F.col("doc_id")) % 4).alias("kind"), letter.alias("letter"))

    if errors:
        reads = reads.withColumn("x", F.aggregate(F.array(*map(drawn, range(errors))), F.col("x"), edit))
    return reads.select(F.col("doc_id").alias("pattern_id"), "x", "doc_id", "start", F.lit(errors).cast("bigint").alias("edits"))


def read_truth_sql(table: str, length: int, errors: int, seed: int = 1, letters: str = "acgt", n_reads: int = 100) -> str:
    """The same reads in DuckDB SQL over a relation with doc_id and seq."""
    d = lambda *p: "('0x' || substr(md5(" + " || '|' || ".join(p) + "), 1, 7))::bigint"
    lit = lambda x: f"'{x}'"
    sql = f"""with r0 as (select doc_id, ({d(lit(seed), lit('start'), 'doc_id')} % (length(seq) - {length} + 1) + 1)::bigint as start, seq from {table} where length(seq) >= {length}
        order by {d(lit(seed), lit('doc'), 'doc_id')}, doc_id limit {n_reads}), e0 as (select doc_id, start, substr(seq, start, {length}) as x from r0)"""
    for i in range(errors):
        at, kind, letter = (d(lit(seed), lit(w), lit(i), "doc_id") for w in ("at", "kind", "letter"))
        sql += f""", a{i} as (select *, {at} % length(x) + 1 as p, {kind} % 4 as kd, substr('{letters}', {letter} % {len(letters)} + 1, 1) as c from e{i}),
        e{i + 1} as (select doc_id, start, case kd when 0 then substr(x, 1, p - 1) || c || substr(x, p) when 1 then substr(x, 1, p - 1) || substr(x, p + 1) else substr(x, 1, p - 1) || c || substr(x, p + 1) end as x from a{i})"""
    return sql + f" select doc_id as pattern_id, x, doc_id, start, {errors}::bigint as edits from e{errors}"
