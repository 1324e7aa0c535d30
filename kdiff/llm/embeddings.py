"""Near-duplicate embeddings by an epsilon grid order join.

Unit vectors are rotated onto their principal axes and sorted by the cells, of width epsilon, of
the leading axes. The sorted sequence is cut into intervals; intervals whose
bounding boxes are more than epsilon apart are never joined. A pair of intervals that is left is
halved again and again in a task, skipping distant halves, until dense products decide. Every link is
counted there, but only a spanning forest of them leaves the task, so a large group of
equal vectors costs its rows and not its pairs.
"""

from __future__ import annotations

import itertools
import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kdiff.llm.common import cut
from kdiff.llm.components import components

#: Vectors of an interval, and of the halves that are multiplied.
INTERVAL, LEAF = 4096, 256
#: Leading axes that order the sequence, those whose cells bring intervals together, and axes of the bounding boxes.
ORDERED, MET, BOXED = 6, 4, 16
#: Least width of a cell; a cell's number has 15 bits.
LEAST_CELL = 1e-4
#: Partial covariance sums that reach the driver at most.
SUMS = 256


def _units(column, dim: int) -> np.ndarray:
    flat = np.asarray(column.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(-1, dim)
    return flat / np.sqrt((flat * flat).sum(1))[:, None]


def _moments(dim: int):
    def run(batches):
        import pyarrow as pa

        total = np.zeros((dim + 1, dim))
        for batch in batches:
            u = _units(batch.column("v"), dim)
            total[:dim] += u.T @ u
            total[dim] += u.sum(0)
        yield pa.RecordBatch.from_pydict({"m": pa.array([total.tobytes()], pa.binary())})

    return run


def _added(batches):
    import pyarrow as pa

    total = 0.0
    for batch in batches:
        for x in batch.column("m"):
            total = total + np.frombuffer(x.as_buffer(), np.float64)
    if not isinstance(total, float):
        yield pa.RecordBatch.from_pydict({"m": pa.array([total.tobytes()], pa.binary())})


def principal_axes(vectors: DataFrame, dim: int) -> np.ndarray:
    """Axes of ``vectors(v)`` by falling variance, as columns; from sums over all vectors."""
    parts = vectors.where(F.size("v") == dim).select("v").mapInArrow(_moments(dim), "m binary").repartition(SUMS).mapInArrow(_added, "m binary").collect()
    total = sum((np.frombuffer(r.m, np.float64) for r in parts), np.zeros((dim + 1) * dim)).reshape(dim + 1, dim)
    _, axes = np.linalg.eigh(total[:dim])
    return np.ascontiguousarray(axes[:, ::-1])


def _rotated(axes, dim: int, epsilon: float):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            sizes = np.asarray(batch.column("v").value_lengths())
            cells = np.zeros((batch.num_rows, ORDERED), np.int32)
            for d in np.unique(sizes):
                rows = np.flatnonzero(sizes == d)
                u = _units(batch.column("v").take(pa.array(rows)), int(d))
                turned = u @ axes.value[:, :ORDERED] if d == dim else u[:, :ORDERED]
                cells[rows, : turned.shape[1]] = np.floor(turned / max(epsilon, LEAST_CELL))
            yield pa.RecordBatch.from_arrays([batch.column("vec_id"), batch.column("v"), pa.array(sizes.astype(np.int32)), *(pa.array(c) for c in cells.T.copy())], names=["vec_id", "v", "dim", *(f"c{i}" for i in range(ORDERED))])

    return run


def _intervals(axes, dim: int):
    def run(batches):
        import pyarrow as pa
        from pyspark import TaskContext

        task, made, held, held_dim, n = TaskContext.get().partitionId(), 0, [], None, 0

        def row():
            ids, v, cells = (np.concatenate(x) for x in zip(*held, strict=True))
            u = v / np.sqrt((v * v).sum(1))[:, None]
            turned = (u @ axes.value if held_dim == dim else u)[:, :BOXED]
            return pa.RecordBatch.from_pydict(
                {
                    "node": pa.array([(task << 32) + made], pa.int64()), "dim": pa.array([held_dim], pa.int32()), "ids": pa.array([ids.tobytes()], pa.binary()), "vectors": pa.array([v.tobytes()], pa.binary()),
                    "cells": pa.array([np.unique(cells)], pa.list_(pa.int64())), "low": pa.array([turned.min(0)], pa.list_(pa.float64())), "high": pa.array([turned.max(0)], pa.list_(pa.float64())),
                }
            )

        for batch in batches:
            sizes = np.asarray(batch.column("dim"))
            cuts = [0, *(np.flatnonzero(np.diff(sizes)) + 1), batch.num_rows]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if a == b:
                    continue
                d = int(sizes[a])
                ids = np.asarray(batch.column("vec_id").slice(a, b - a))
                v = np.asarray(batch.column("v").slice(a, b - a).flatten().to_numpy(zero_copy_only=False), np.float64).reshape(-1, d)
                cell = sum((np.asarray(batch.column(f"c{i}").slice(a, b - a)).astype(np.int64) + (1 << 14)) << (15 * i) for i in range(MET))
                while len(ids):
                    if held and (held_dim != d or n >= INTERVAL):
                        yield row()
                        made, held, n = made + 1, [], 0
                    take = min(len(ids), INTERVAL - n)
                    held.append((ids[:take], v[:take], cell[:take]))
                    held_dim, n, ids, v, cell = d, n + take, ids[take:], v[take:], cell[take:]
        if held:
            yield row()

    return run


def _dense(a_ids, a, a_norm, b_ids, b, b_norm, least: float, same: bool):
    """Links between two runs of vectors: counts of each side, and a spanning forest as (id, id)."""
    dots = a @ b.T
    cosine = dots / (a_norm[:, None] * b_norm[None, :])
    linked = cosine >= least
    for i, j in zip(*np.nonzero(np.abs(cosine - least) < 1e-12), strict=True):  # decided on the exact sum
        linked[i, j] = math.fsum((a[i] * b[j]).tolist()) / (a_norm[i] * b_norm[j]) >= least
    linked &= a_ids[:, None] != b_ids[None, :]
    rows, columns = linked.sum(1), linked.sum(0)
    if not rows.any():
        return rows, columns, []
    big = len(a) + len(b)
    x, y = np.where(rows > 0, np.arange(len(a)), big), np.full(len(b), big)
    if same:
        x = np.arange(len(a))
    while True:  # labels: the least place that is reached
        y2 = np.minimum(y, np.where(linked, x[:, None], big).min(0))
        x2 = np.minimum(x, np.where(linked, y2[None, :], big).min(1))
        if (x2 == x).all() and (y2 == y).all():
            break
        x, y = x2, y2
    at = [(a_ids[i], a_ids[x[i]]) for i in np.flatnonzero((rows > 0) & (x != np.arange(len(a))))] + [(b_ids[j], a_ids[y[j]]) for j in np.flatnonzero(columns > 0)]
    return rows, columns, at


def _joined(axes, dim: int, least: float, epsilon: float):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for k in range(batch.num_rows):
                d = batch.column("dim")[k].as_py()
                same = batch.column("a")[k].as_py() == batch.column("b")[k].as_py()
                sides = []
                for side in "ab":
                    ids = np.frombuffer(batch.column(f"ids_{side}")[k].as_buffer(), np.int64)
                    v = np.frombuffer(batch.column(f"vectors_{side}")[k].as_buffer(), np.float64).reshape(-1, d)
                    norm = np.sqrt((v * v).sum(1))
                    turned = v / norm[:, None]
                    sides.append((ids, v, norm, (turned @ axes.value if d == dim else turned)[:, :BOXED], np.zeros(len(ids), np.int64)))
                edges: list[tuple[int, int]] = []

                def box(side, lo, hi, kept={}):  # noqa: B006
                    part = sides[side][3][lo:hi]
                    return part.min(0), part.max(0)

                def halves(lo, hi):
                    middle = lo + max(LEAF, (hi - lo) // 2)
                    return [(lo, hi)] if hi - lo <= LEAF else [(lo, middle), (middle, hi)]

                todo = [((0, len(sides[0][0])), (0, len(sides[1][0])))]
                while todo:
                    x, y = todo.pop()
                    if same and x[0] > y[0]:
                        continue
                    (low, high), (low2, high2) = box(0, *x), box(1, *y)
                    gap = np.maximum(np.maximum(low2 - high, low - high2), 0)
                    if (gap * gap).sum() > epsilon * epsilon + 1e-9:
                        continue
                    if x[1] - x[0] > LEAF or y[1] - y[0] > LEAF:
                        todo += [(i, j) for i in halves(*x) for j in halves(*y)]
                        continue
                    one = same and x == y
                    rows, columns, found = _dense(*(s[x[0] : x[1]] for s in sides[0][:3]), *(s[y[0] : y[1]] for s in sides[1][:3]), least, one)
                    sides[0][4][x[0] : x[1]] += rows
                    if not one:
                        sides[1][4][y[0] : y[1]] += columns
                    edges += found
                ids = np.concatenate([s[0] for s in sides])
                counts = np.concatenate([s[4] for s in sides])
                own = counts > 0
                pairs = np.array(sorted(set(edges)), np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([ids[own], pairs[:, 0]])), pa.array(np.concatenate([np.full(int(own.sum()), -1), pairs[:, 1]]), mask=np.concatenate([np.ones(int(own.sum()), bool), np.zeros(len(pairs), bool)])), pa.array(np.concatenate([counts[own], np.zeros(len(pairs), np.int64)]))], names=["a", "b", "n"])

    return run


class GridJoin:
    """Links of ``vectors(vec_id, embedding)`` with a cosine of ``least`` or more.

    Null and zero vectors, and vectors with null or non-finite components, link with nothing, nor do
    vectors of different lengths. Equal rows are one. Rows that repeat a vec_id with another vector are one vec_id with all
    their links, and a neighbour's n_links counts each of these vectors; a row without a
    vec_id links with nothing. Other columns are ignored.
    """

    def __init__(self, vectors: DataFrame, least: float = 0.95):
        self.least, self.epsilon = least, math.sqrt(max(0.0, 2 - 2 * least))
        self.vectors = vectors.select("vec_id", F.col("embedding").cast("array<double>").alias("v"))

    def links(self) -> DataFrame:
        """(a, b, n): counts of links in parts (b is null), and edges of spanning forests (n is 0)."""
        bad = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
        some = F.exists("v", lambda x: x != 0)
        good = self.vectors.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & ~bad & some).distinct()
        spark = good.sparkSession
        sizes = {r[0]: r[1] for r in good.groupBy(F.size("v")).count().orderBy(F.desc("count"), F.size("v")).collect()}
        dim = next(iter(sizes), 1)
        axes = spark.sparkContext.broadcast(principal_axes(good, dim))
        width = max(1, math.ceil(sum(sizes.values()) / INTERVAL))
        cells = ["dim", *(f"c{i}" for i in range(ORDERED))]
        placed = good.mapInArrow(_rotated(axes, dim, self.epsilon), "vec_id long, v array<double>, dim int, " + ", ".join(f"c{i} int" for i in range(ORDERED)))
        ordered = placed.repartitionByRange(width, *cells, "vec_id").sortWithinPartitions(*cells, "vec_id")
        nodes = cut(ordered.mapInArrow(_intervals(axes, dim), "node long, dim int, ids binary, vectors binary, cells array<long>, low array<double>, high array<double>"))
        # intervals meet where they hold cells that touch on all the leading axes, then by the distance of their boxes
        spread = nodes.select("node", "dim", F.explode("cells").alias("cell"))
        steps = [sum(d * (1 << 15 * i) for i, d in enumerate(ds)) for ds in itertools.product((-1, 0, 1), repeat=MET)]
        near = spread.withColumn("step", F.explode(F.array(*(F.lit(x).cast("long") for x in steps)))).select(F.col("node").alias("b"), "dim", (F.col("cell") + F.col("step")).alias("cell"))
        met = spread.withColumnRenamed("node", "a").join(near, ["dim", "cell"]).where("a <= b").select("a", "b").distinct()
        box = lambda s: nodes.select(F.col("node").alias(s), *([F.col("dim")] if s == "a" else []), F.col("low").alias(f"low_{s}"), F.col("high").alias(f"high_{s}"))
        pairs = met.join(box("a"), "a").join(box("b"), "b")
        gaps = F.zip_with(F.zip_with("low_a", "high_b", lambda x, y: x - y), F.zip_with("low_b", "high_a", lambda x, y: x - y), lambda x, y: F.greatest(x, y, F.lit(0.0)))
        pairs = pairs.where(F.aggregate(gaps, F.lit(0.0), lambda acc, g: acc + g * g) <= self.epsilon**2 + 1e-9).select("a", "b", "dim")
        side = lambda s: nodes.select(F.col("node").alias(s), F.col("ids").alias(f"ids_{s}"), F.col("vectors").alias(f"vectors_{s}"))
        return pairs.join(side("a"), "a").join(side("b"), "b").mapInArrow(_joined(axes, dim, self.least, self.epsilon), "a long, b long, n long")

    def classes(self) -> DataFrame:
        """(vec_id, n_links, component_id, kept) for each vec_id."""
        found = cut(self.links())
        counts = found.where("b is null").groupBy(F.col("a").alias("vec_id")).agg(F.sum("n").alias("n_links"))
        ids = components(found.where("b is not null").select("a", "b")).withColumnRenamed("id", "vec_id")
        every = self.vectors.select("vec_id").distinct()
        out = every.join(counts, "vec_id", "left").join(ids, "vec_id", "left")
        component = F.coalesce("component_id", "vec_id")
        return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"))
