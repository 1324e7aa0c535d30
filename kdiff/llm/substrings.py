"""Substring deduplication by content-defined chunks.

A gear rolling hash over a text's bytes ends a chunk at the words where some bits of it are 0, so chunks
begin and end alike wherever the same words stand, whatever was inserted before. Chunks
are joined by a digest of 128 bits; runs of chunks that other documents hold too are repeated passages.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kdiff.llm import wordhash as wh
from kdiff.llm.common import whole_text

#: Bits of the gear hash that must be 0, the window they depend on in bytes, words of a chunk at least and most.
BITS, WINDOW, LEAST, MOST = 0xC000, 16, 3, 24
#: Words of a run of repeated chunks that make a passage.
PASSAGE = 16


def _gear(raw: np.ndarray) -> np.ndarray:
    """Rolling hash at each byte; the bits looked at depend on the last ``WINDOW`` bytes."""
    with np.errstate(over="ignore"):
        table = (wh.mix(np.arange(1, 257, dtype=np.uint64) * wh.BASE) >> np.uint64(32)).astype(np.uint32)
        h, width = table[raw], 1
        while width < WINDOW:  # sums over the last width bytes, doubled
            wider = h.copy()
            wider[width:] += h[:-width] << np.uint32(width)
            h, width = wider, 2 * width
    return h


def chunks(raw: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """Chunks of the texts in a slice: document, digest (two numbers), place in the text, words, start and end in code points."""
    doc, hashes, starts, ends = wh.words(raw, offsets, fold=False)
    n = len(doc)
    if not n:
        return {k: np.zeros(0, np.int64) for k in ("doc", "d1", "d2", "seq", "words", "start", "end")}
    h = _gear(raw)
    candidate = ((h[ends - 1] & np.uint32(BITS)) == 0) & (ends - offsets[doc] >= WINDOW)
    cut = candidate.copy()
    for k in range(1, LEAST):  # only what stands before a word decides, so cuts fall alike in copies
        cut[k:] &= ~(candidate[:-k] & (doc[k:] == doc[:-k]))
    last = np.append(doc[1:] != doc[:-1], True)
    first = np.concatenate([[True], (cut | last)[:-1]])
    run_from = np.flatnonzero(first)
    run = np.cumsum(first) - 1
    at = np.arange(n) - run_from[run]
    stop = cut | last | (at % MOST == MOST - 1)
    begin = np.concatenate([[0], np.flatnonzero(stop)[:-1] + 1])
    end = np.flatnonzero(stop)
    up, down = wh._power(n + 1)
    digests = []
    with np.errstate(over="ignore"):
        for a, b in ((wh.MIX_A, wh.STEP), (wh.MIX_B, wh.BASE)):
            total = np.concatenate([[np.uint64(0)], np.cumsum(wh.mix(hashes * a + b) * up[:n], dtype=np.uint64)])
            digests.append(wh.mix((total[end + 1] - total[begin]) * down[begin] + (end - begin + 1).astype(np.uint64) * b).view(np.int64))
    lead = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])
    d = doc[begin]
    seq = np.arange(len(begin)) - np.searchsorted(d, d)
    origin = lead[offsets[d]]
    return {"doc": d, "d1": digests[0], "d2": digests[1], "seq": seq, "words": end - begin + 1, "start": lead[starts[begin]] - origin, "end": lead[ends[end]] - origin}


def _chunked(*keys: str):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for row, end, raw, offsets in wh.text_slices(batch.column("text")):
                c = chunks(raw, offsets)
                packed = lambda x, y: pa.array((c[x].astype(np.int64) << 32) | c[y].astype(np.int64))  # noqa: B023, E731
                own = [batch.column(k).slice(row, end - row).take(pa.array(c["doc"])) for k in keys]
                yield pa.RecordBatch.from_arrays([*own, pa.array(c["d1"]), pa.array(c["d2"]), packed("seq", "words"), packed("start", "end")], names=[*keys, "d1", "d2", "place", "span"])

    return run


def _without(at: int, spans: str):
    """Batches with the spans of column ``spans`` taken out of the text at place ``at``, and without that column."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            gone, texts = batch.column(spans).to_pylist(), batch.column(at).to_pylist()
            for i, cuts in enumerate(gone):
                if cuts:
                    ends = [0, *(x["end"] for x in cuts)]
                    texts[i] = "".join(texts[i][a:b] for a, b in zip(ends, [*(x["start"] for x in cuts), len(texts[i])], strict=True))
            columns = [pa.array(texts, pa.string()) if k == at else batch.column(k) for k in range(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays(columns, names=batch.schema.names[:-1])

    return run


class SubstringDedup:
    """Passages of ``docs`` (doc_id, text) that other documents hold too.

    Rows that repeat a doc_id are one document; rows without one are ignored, as are null and
    empty texts. The first occurrence of a chunk, by doc_id, is the one that stays.
    """

    def __init__(self, docs: DataFrame, passage: int = PASSAGE):
        self.docs, self.passage = docs, passage
        source = whole_text(docs.where("doc_id is not null"), "doc_id")
        self.chunks = source.mapInArrow(_chunked("doc_id"), "doc_id long, d1 long, d2 long, place long, span long")

    def repeated(self, chunked: DataFrame | None = None) -> DataFrame:
        """Chunks in more than one document: doc_id (and what else ``chunked`` names a row by), seq, words, start, end, first_doc_id."""
        held = self.chunks.groupBy("d1", "d2").agg(F.min("doc_id").alias("first_doc_id"), F.max("doc_id").alias("last_")).where("first_doc_id <> last_").drop("last_")
        low = lambda c: F.col(c).bitwiseAND(F.lit(0xFFFFFFFF)).cast("int")
        high = lambda c: F.shiftright(F.col(c), 32).cast("int")
        chunked = self.chunks if chunked is None else chunked
        return chunked.join(held, ["d1", "d2"]).select(*chunked.columns[:-4], high("place").alias("seq"), low("place").alias("words"), high("span").alias("start"), low("span").alias("end"), "first_doc_id")

    def passages(self) -> DataFrame:
        """(doc_id, n_passages, n_repeat_words, n_removed_words, first_doc_ids, spans) of documents with a repeated passage.

        ``spans`` lists the passages, 'start:end' in code points, end exclusive; ``n_removed_words``
        counts words of chunks whose first occurrence is in another document; ``first_doc_ids`` are those others.
        """
        rows = F.array_sort(F.collect_set(F.struct("seq", "words", "start", "end", "first_doc_id")))
        empty = F.array().cast("array<struct<seq:int,words:int,start:int,end:int,removed:int,first:array<bigint>>>")
        by_doc = self.repeated().groupBy("doc_id").agg(rows.alias("c"))
        mine = F.col("doc_id")

        def step(acc, x):
            gone = F.when(x["first_doc_id"] != mine, x["words"]).otherwise(F.lit(0))
            other = F.when(x["first_doc_id"] != mine, F.array(x["first_doc_id"])).otherwise(F.array().cast("array<bigint>"))
            last = acc["now"]
            joined = last["seq"] + 1 == x["seq"]
            fresh = F.struct(x["seq"].alias("seq"), x["words"].alias("words"), x["start"].alias("start"), x["end"].alias("end"), gone.alias("removed"), other.alias("first"))
            longer = F.struct(x["seq"].alias("seq"), (last["words"] + x["words"]).alias("words"), last["start"].alias("start"), x["end"].alias("end"), (last["removed"] + gone).alias("removed"), F.array_union(last["first"], other).alias("first"))
            keep = ~joined & (last["words"] >= self.passage)
            full = keep & (F.size(acc["few"]) >= 64)
            done = F.when(keep, F.array(last)).otherwise(empty)
            few = F.concat(F.when(full, empty).otherwise(acc["few"]), done)
            many = F.when(full, F.concat(acc["many"], F.array(acc["few"]))).otherwise(acc["many"])
            return F.struct(F.when(joined, longer).otherwise(fresh).alias("now"), few.alias("few"), many.alias("many"))

        nothing = F.struct(F.lit(-2).alias("seq"), F.lit(0).alias("words"), F.lit(0).alias("start"), F.lit(0).alias("end"), F.lit(0).alias("removed"), F.array().cast("array<bigint>").alias("first"))
        start = F.struct(nothing.alias("now"), empty.alias("few"), F.array().cast("array<array<struct<seq:int,words:int,start:int,end:int,removed:int,first:array<bigint>>>>").alias("many"))
        final = lambda acc: F.filter(F.concat(F.flatten(acc["many"]), acc["few"], F.array(acc["now"])), lambda p: p["words"] >= self.passage)
        runs = by_doc.select("doc_id", F.aggregate("c", start, step, final).alias("p")).where(F.size("p") > 0)
        total = lambda f: F.aggregate("p", F.lit(0).cast("long"), lambda acc, x: acc + x[f])
        return runs.select(
            "doc_id", F.size("p").cast("long").alias("n_passages"), total("words").alias("n_repeat_words"), total("removed").alias("n_removed_words"),
            F.array_sort(F.array_distinct(F.flatten(F.transform("p", lambda x: x["first"])))).alias("first_doc_ids"),
            F.array_join(F.transform("p", lambda x: F.concat_ws(":", x["start"].cast("string"), x["end"].cast("string"))), ",").alias("spans"),
        )

    def deduplicated(self) -> DataFrame:
        """``docs`` without the passages that an earlier document, by doc_id, holds too.

        What goes is runs of neighbouring chunks with ``passage`` words or more in all, each of them first seen in a
        document before; single repeated chunks stay. A row loses what its own text repeats: rows that share a
        doc_id and differ are cut each by itself, and equal ones alike. Rows without a doc_id or a text, and all other columns, stay as they are.
        """
        digest = F.xxhash64(F.col("text"))
        named = self.docs.where("doc_id is not null").select("doc_id", digest.alias("row"), "text")
        gone = self.repeated(whole_text(named, "doc_id", "row").mapInArrow(_chunked("doc_id", "row"), "doc_id long, row long, d1 long, d2 long, place long, span long"))
        gone = gone.where("first_doc_id < doc_id").select("doc_id", "row", "seq", "words", "start", "end").distinct()
        place = F.row_number().over(Window.partitionBy("doc_id", "row").orderBy("seq"))
        runs = gone.withColumn("run", F.col("seq") - place).groupBy("doc_id", "row", "run").agg(F.sum("words").alias("words"), F.min("start").alias("start"), F.max("end").alias("end")).where(F.col("words") >= self.passage)
        spans = runs.groupBy(F.col("doc_id").alias("gone_doc_"), F.col("row").alias("gone_row_")).agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("gone_"))
        names = self.docs.columns
        own = [F.col(c).alias(f"own_{i}") for i, c in enumerate(names)]
        held = self.docs.select(*own, F.col("doc_id").alias("doc_"), digest.alias("row_"))
        held = held.join(spans, (F.col("doc_") == F.col("gone_doc_")) & (F.col("row_") == F.col("gone_row_")), "left").select(*(f"own_{i}" for i in range(len(names))), "gone_")
        types = ", ".join(f"own_{i} {f.dataType.simpleString()}" for i, f in enumerate(self.docs.schema))
        return held.mapInArrow(_without(names.index("text"), "gone_"), types).toDF(*names)
