"""Patterns with errors on unbounded streams of symbols, one stream for each key.

The state of a key is the last column of the free-start matrix of each pattern, which is all that
the next symbol needs. Symbols are put in order of time within a micro-batch; one that comes
behind the key's last symbol cannot be put into a column any more and is counted as late.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

OUTPUT = "user_id bigint, pattern_id bigint, ts timestamp, place bigint, distance bigint, late bigint"
STATE = "columns string, place bigint, last_us bigint, last_id bigint"


def motif_hits(events: DataFrame, patterns: list[tuple[int, str]], k: int, watermark: str = "1 hour") -> DataFrame:
    """Hits on a stream of (user_id, ts, event_id, event_type): where each ends, its place in the key's stream, its best distance.

    A row with a null pattern counts late symbols of a micro-batch.
    """
    from kdiff.operators.kernels import column_step, encode

    codes = [(i, encode(x)) for i, x in patterns]

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.exists:
            text, place, last_us, last_id = state.get
            columns = [np.array(c) for c in json.loads(text)]
        else:
            place, last_us, last_id = 0, -(1 << 62), -(1 << 62)
            columns = [np.arange(len(x) + 1) for _, x in codes]
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        out, late = [], 0
        for ts, event_id, letter in zip(rows["ts"], rows["event_id"], rows["letter"], strict=True):
            us = ts.value // 1000
            if (us, event_id) <= (last_us, last_id):
                late += 1
                continue
            place, last_us, last_id = place + 1, us, int(event_id)
            for n, (pattern_id, x) in enumerate(codes):
                columns[n] = column_step(columns[n], int(encode(letter)[0]), x, False)
                if columns[n][-1] <= k:
                    out.append((int(key[0]), pattern_id, ts, place, int(columns[n][-1]), None))
        if late:
            out.append((int(key[0]), None, None, None, None, late))
        state.update((json.dumps([c.tolist() for c in columns]), place, int(last_us), int(last_id)))
        frame = pd.DataFrame(out, columns=["user_id", "pattern_id", "ts", "place", "distance", "late"])
        yield frame.astype({"pattern_id": "Int64", "place": "Int64", "distance": "Int64", "late": "Int64"})

    source = events.withColumn("ts", F.col("ts").cast("timestamp")).where("user_id is not null and ts is not null").withWatermark("ts", watermark)
    rows = source.select("user_id", "ts", "event_id", F.substring("event_type", 1, 1).alias("letter"))
    return rows.groupBy("user_id").applyInPandasWithState(step, OUTPUT, STATE, "append", GroupStateTimeout.NoTimeout)


def hit_windows(hits: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Hits in tumbling, or with ``slide`` sliding, windows of event time, by pattern."""
    return hits.where("pattern_id is not null").groupBy(F.window("ts", size, slide or size).alias("w"), "pattern_id").agg(F.count("*").alias("hits"), F.min("distance").alias("least")).select(F.col("w.start").alias("from_ts"), "pattern_id", "hits", "least")


def hit_sessions(hits: DataFrame, gap: str = "12 hours") -> DataFrame:
    """Hits of a key and pattern that follow each other within ``gap`` are a session."""
    rows = hits.where("pattern_id is not null")
    return rows.groupBy("user_id", "pattern_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("hits")).select("user_id", "pattern_id", F.col("s.start").alias("from_ts"), F.col("s.end").alias("to_ts"), "hits")


def search_documents(docs: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    """Stateless search of a stream of (doc_id, seq), micro-batch by micro-batch."""
    from kdiff.operators.search import search_online

    return search_online(docs, patterns, k, method="exact_pieces")


def run_to_table(frame: DataFrame, path: str, checkpoint: str, mode: str = "append"):
    """Works off what is there and stops: ``frame`` to parquet files by micro-batches."""
    query = frame.writeStream.format("parquet").outputMode(mode).option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query
