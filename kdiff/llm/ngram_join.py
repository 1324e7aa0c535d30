"""N-gram Jaccard join by prefix filters under several global token orders.

Tokens are hashed word shingles. A document's prefix under one global order holds
its first ``size - required overlap + 1`` tokens; two documents that reach the
threshold share a prefix token under *every* order. Postings are made under the
first order, the prefixes under the others are intersected before a pair is verified
on its whole sets.

All orders put frequent tokens last. Frequencies come from a table of counters over all
documents, of fixed size (``SLOTS``), so passages that many documents share do not enter
prefixes; any order is correct, a better one only makes postings shorter. Equal sets are
joined once. In each posting list all members are first compared with one
pivot, as far as their places in the order allow the overlap; only pairs whose members are then still in different components are compared, so a
group of thousands of near copies costs its size and not its square.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kdiff.llm import wordhash as wh
from kdiff.llm.common import cut, whole_text
from kdiff.llm.components import components

#: Counters of token frequencies; fixed, so the broadcast table has this many bytes.
SLOTS_BITS = 22
SLOTS, BLOCKS = 1 << SLOTS_BITS, 16
#: Seeds of the token orders after the first.
ORDERS = (0x51ED270B0A1FC4D7, 0xA24BAED4963EE407)
#: Candidate ids up to which their set is broadcast to the scan of the texts (some 32 MB).
BROADCAST_IDS = 2_000_000


def _slot(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - SLOTS_BITS)).astype(np.int64)


def _sets(column, n: int):
    """(first row, documents relative to it, sorted distinct tokens) by slices of rows."""
    for row, end, raw, offsets in wh.text_slices(column):
        doc, hashes, _, _ = wh.words(raw, offsets, fold=True)
        yield row, end, *wh.distinct(*wh.shingles(doc, hashes, n))


def _count(n: int):
    def run(batches):
        import pyarrow as pa

        total = np.zeros(SLOTS, np.int32)
        for batch in batches:
            for *_, values in _sets(batch.column("text"), n):
                np.add.at(total, _slot(values), 1)
        parts = total.reshape(BLOCKS, -1)
        yield pa.RecordBatch.from_pydict({"block": pa.array(range(BLOCKS), pa.int32()), "counts": pa.array([zlib.compress(p.astype(np.int64).tobytes(), 1) for p in parts], pa.binary())})

    return run


def _add(batches):
    import pyarrow as pa

    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for block, counts in zip(batch.column("block").to_pylist(), batch.column("counts"), strict=True):
            x = np.frombuffer(zlib.decompress(counts.as_py()), np.int64)
            total[block] = total[block] + x if block in total else x
    yield pa.RecordBatch.from_pydict({"block": pa.array(list(total), pa.int32()), "counts": pa.array([zlib.compress(x.tobytes(), 1) for x in total.values()], pa.binary())})


def token_levels(docs: DataFrame, n: int) -> bytes:
    """Four times log2 of each counter over all documents, one byte a counter."""
    parts = docs.select("text").mapInArrow(_count(n), "block int, counts binary")
    for width in (256, 1):  # tasks first meet in some hundreds of groups, then in one for each block
        parts = parts.repartition(width * BLOCKS if width == 1 else width, *(["block"] if width == 1 else [])).mapInArrow(_add, "block int, counts binary")
    total = np.zeros((BLOCKS, SLOTS // BLOCKS), np.int64)
    for row in parts.collect():  # BLOCKS rows for each of at most BLOCKS tasks, whatever the input
        total[row.block] += np.frombuffer(zlib.decompress(row.counts), np.int64)
    return (4 * np.log2(total.ravel() + 1)).astype(np.uint8).tobytes()


def _signed(levels, n: int, num: int, den: int):
    schema_orders = 1 + len(ORDERS)

    def run(batches):
        import pyarrow as pa

        level = np.frombuffer(levels.value, np.uint8)
        for batch in batches:
            ids = batch.column("doc_id")
            for row, end, doc, values in _sets(batch.column("text"), n):
                rows = end - row
                size = np.bincount(doc, minlength=rows)
                first = np.concatenate([[0], size.cumsum()])
                prefix = np.where(size > 0, size - (num * size + den - 1) // den + 1, 0)
                with np.errstate(over="ignore"):
                    once, twice = (np.concatenate([[np.uint64(0)], wh.mix(values * c + s).cumsum(dtype=np.uint64)]) for c, s in ((wh.BASE, wh.MIX_A), (wh.STEP, wh.MIX_B)))
                    keys = [(x[first[1:]] - x[first[:-1]]).view(np.int64) for x in (once, twice)]
                    found, rare = [], level[_slot(values)]
                    starts = np.concatenate([[0], prefix.cumsum()]).astype(np.int32)
                    for seed in (0, *ORDERS):
                        rank = values if not seed else wh.mix(values ^ np.uint64(seed))
                        order = np.lexsort((rank, rare, doc))
                        lead = np.arange(len(order)) - first[doc] < prefix[doc]
                        chosen = values[order[lead]]
                        found.append(pa.array(chosen.view(np.int64)) if not seed else pa.array((chosen >> np.uint64(32)).astype(np.uint32).view(np.int32)))
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(row, rows), pa.array(size.astype(np.int64)), pa.array(keys[0]), pa.array(keys[1]), *(pa.ListArray.from_arrays(pa.array(starts), x) for x in found)],
                    names=["doc_id", "n", "k1", "k2", *(f"p{i}" for i in range(schema_orders))],
                )

    return run


def signatures(docs: DataFrame, n: int, num: int, den: int) -> DataFrame:
    """(doc_id, n, k1, k2, p0, p1, p2): set size, digest of the set, prefixes under each order."""
    levels = docs.sparkSession.sparkContext.broadcast(token_levels(docs, n))
    return docs.mapInArrow(_signed(levels, n, num, den), "doc_id long, n long, k1 long, k2 long, p0 array<long>, p1 array<int>, p2 array<int>")


def _packed(n: int):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            ids = batch.column("doc_id")
            for row, end, doc, values in _sets(batch.column("text"), n):
                bounds = np.searchsorted(doc, np.arange(end - row + 1))
                yield pa.RecordBatch.from_arrays([ids.slice(row, end - row), pa.array([values[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)], pa.binary())], names=["id", "tokens"])

    return run


def _verified(num: int, den: int):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            keep = []
            for x, y in zip(batch.column("x"), batch.column("y"), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                at = np.searchsorted(x, y)
                at[at == len(x)] = 0
                both = int((x[at] == y).sum()) if len(x) else 0
                keep.append(den * both >= num * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


class NgramJoin:
    """Links documents whose sets of ``n``-word shingles have a Jaccard similarity of ``num / den`` or more.

    ``docs`` needs doc_id and text; other columns are ignored. A null text is empty, and
    an empty set is linked with nothing. Rows that repeat a doc_id count as one document.
    Rows without a doc_id are kept in ``classes`` with a null component and linked with nothing.
    """

    def __init__(self, docs: DataFrame, n: int = 5, num: int = 80, den: int = 100):
        self.n, self.num, self.den = n, num, den
        self.docs = whole_text(docs, "doc_id")
        self.spark = docs.sparkSession
        self.signed = cut(signatures(self.docs, n, num, den))

    def _reach(self, n: str, pos: str, other: str):
        """The tokens from ``pos`` on still allow the overlap that two such sizes need.

        It holds at the first token that two linked documents share, so a posting for
        which it fails can't be the one that brings them together.
        """
        return (F.col(n) - F.col(pos)) * (self.num + self.den) >= (F.col(n) + F.col(other)) * self.num

    def members(self) -> DataFrame:
        """(doc_id, n, rep): the least doc_id with the same set."""
        keyed = self.signed.select("doc_id", "n", "k1", "k2").where("n > 0 and doc_id is not null")
        least = keyed.groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"))
        return keyed.join(least, ["k1", "k2"]).select("doc_id", "n", "rep")

    def _ids(self, pairs: DataFrame) -> DataFrame:
        return cut(pairs.select(F.col("a").alias("doc_id")).union(pairs.select(F.col("b").alias("doc_id"))).distinct())

    def _only(self, rows: DataFrame, ids: DataFrame) -> DataFrame:
        """Rows of these ids; the ids are broadcast up to ``BROADCAST_IDS``, else both sides shuffled."""
        return rows.join(F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids, "doc_id", "left_semi")

    def verify(self, pairs: DataFrame) -> DataFrame:
        """Those of ``pairs(a, b)`` that reach the threshold on their whole sets."""
        pairs = cut(pairs)
        own = self._only(self.signed.where("n > 0"), self._ids(pairs)).select(F.col("doc_id").alias("b"), "p1", "p2")
        other = own.select(F.col("b").alias("a"), F.col("p1").alias("q1"), F.col("p2").alias("q2"))
        joined = pairs.join(own, "b").join(other, "a")
        pairs = cut(joined.where(F.arrays_overlap("p1", "q1") & F.arrays_overlap("p2", "q2")).select("a", "b"))
        sets = self._only(self.docs, self._ids(pairs)).mapInArrow(_packed(self.n), "id long, tokens binary")
        whole = pairs.join(sets.select(F.col("id").alias("b"), F.col("tokens").alias("y")), "b").join(sets.select(F.col("id").alias("a"), F.col("tokens").alias("x")), "a")
        return whole.select("a", "b", "x", "y").mapInArrow(_verified(self.num, self.den), "a long, b long")

    def classes(self) -> DataFrame:
        """(doc_id, n_shingles, component_id) for each row of the input."""
        members = cut(self.members())
        reps = cut(members.where("doc_id = rep").select("doc_id").distinct())
        place = F.shiftleft(F.col("n"), 32).bitwiseOR(F.col("pos"))  # one number a posting besides its token and document
        posted = self._only(self.signed, reps).select("doc_id", "n", F.posexplode("p0").alias("pos", "tok")).select("tok", "doc_id", place.alias("place"))
        lists = posted.groupBy("tok").agg(F.count("*").alias("size")).where("size > 1").select("tok")
        posted = cut(posted.join(lists, "tok").select("tok", "doc_id", F.shiftright("place", 32).alias("n"), F.col("place").bitwiseAND(F.lit(0xFFFFFFFF)).alias("pos")))
        # the pivot has the fewest rarer tokens, so it is the most central member
        first = posted.groupBy("tok").agg(F.min(F.struct("pos", "doc_id", "n")).alias("p"))
        posted = posted.join(first.select("tok", F.col("p.doc_id").alias("pivot"), F.col("p.n").alias("pivot_n"), F.col("p.pos").alias("pivot_pos")), "tok")
        star = posted.where((F.col("pivot") != F.col("doc_id")) & self._reach("n", "pos", "pivot_n") & self._reach("pivot_n", "pivot_pos", "n")).select(F.least("pivot", "doc_id").alias("a"), F.greatest("pivot", "doc_id").alias("b")).distinct()
        links = cut(self.verify(star))
        found = cut(components(links))
        # what is left: pairs in a list that no chain of links joins yet
        named = posted.join(found, posted.doc_id == found.id, "left").select("tok", "doc_id", "n", "pos", "pivot", F.coalesce("component_id", "doc_id").alias("c"))
        mixed = named.groupBy("tok").agg(F.min("c").alias("low"), F.max("c").alias("high")).where("low <> high").select("tok", F.col("low").alias("main"))
        left = cut(named.join(mixed, "tok").where("doc_id <> pivot"))
        x = left.where("c <> main").select("tok", F.col("doc_id").alias("a"), F.col("n").alias("n_a"), F.col("pos").alias("pos_a"), F.col("c").alias("c_a"))
        y = left.select("tok", F.col("doc_id").alias("b"), F.col("n").alias("n_b"), F.col("pos").alias("pos_b"), F.col("c").alias("c_b"), "main")
        apart = (F.col("c_a") != F.col("c_b")) & ((F.col("c_b") == F.col("main")) | (F.col("a") < F.col("b")))
        rest = x.join(y, (x.tok == y.tok) & apart & self._reach("n_a", "pos_a", "n_b") & self._reach("n_b", "pos_b", "n_a"))
        more = cut(self.verify(rest.select("a", "b").distinct()))
        ids = components(links.union(more))
        classed = members.join(ids, members.rep == ids.id, "left").select("doc_id", F.coalesce("component_id", "rep").alias("component_id")).groupBy("doc_id").agg(F.min("component_id").alias("component_id"))
        return self.signed.select("doc_id", F.col("n").alias("n_shingles")).join(classed, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))

    def representatives(self) -> DataFrame:
        """Ids of the documents that stay: the least of each component, and those linked with nothing."""
        return self.classes().where("doc_id = component_id").select("doc_id").distinct()

    def only(self, docs: DataFrame, ids: DataFrame) -> DataFrame:
        """One row of ``docs`` for each of ``ids``, and those without a doc_id."""
        named, without = docs.where("doc_id is not null"), docs.where("doc_id is null")
        kept = self._only(named, cut(ids)).select(*docs.columns)
        twice = cut(named.groupBy("doc_id").count().where("count > 1").select("doc_id"))
        if twice.isEmpty():
            return kept.union(without)
        # of rows that repeat an id the one whose text has the least hash, so that any run keeps the same text
        rows = self._only(kept, twice).select("doc_id", F.struct(*docs.columns).alias("row_"), F.xxhash64("text").alias("hash_"))
        first = rows.groupBy("doc_id").agg(F.min_by("row_", "hash_").alias("row_")).select("row_.*")
        side = F.broadcast(twice) if twice.count() <= BROADCAST_IDS else twice
        return kept.join(side, "doc_id", "left_anti").select(*docs.columns).union(first).union(without)
