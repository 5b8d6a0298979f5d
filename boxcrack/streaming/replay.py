"""Queries as a stream: each micro-batch replays against the index, which cracks as it answers."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from boxcrack.operators.engine import CrackedBoxIndex
from boxcrack.operators.joins import broadcast_checked
from boxcrack.sources.datasets import AXES


def start(index: CrackedBoxIndex, stream: DataFrame, out: str, checkpoint: str, lateness: float | None = None) -> StreamingQuery:
    """Answers of a stream (ts, qid, x_lo, ...) as Parquet under out, a folder a batch.

    Within a batch queries run in the order of (ts, qid). A batch that runs again overwrites its own folder, so its
    answers appear once; cracks that it has made already change no answer. Late queries come in a later batch: they are
    answered all the same and only their place in the adaptation changes. lateness: queries more than so many seconds
    behind the latest time of earlier batches are marked late, and late_answers() is the side output of them alone.
    """
    d = index.d
    latest: dict[str, float] = {}

    def batch(rows: DataFrame, number: int) -> None:
        answers, newest = [], latest.get("ts", float("-inf"))
        for r in rows.orderBy("ts", "qid").toLocalIterator():  # a micro-batch of queries
            a = index.count([r[f"{c}_lo"] for c in AXES[:d]], [r[f"{c}_hi"] for c in AXES[:d]])
            at = r["ts"].timestamp()
            answers.append((r["ts"], r["qid"], a.n_hits, a.pieces, lateness is not None and at < newest - lateness))
            latest["ts"] = max(latest.get("ts", at), at)
        schema = "ts timestamp, qid bigint, n_hits bigint, pieces int, late boolean"
        rows.sparkSession.createDataFrame(answers, schema).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def late_answers(answers: DataFrame) -> DataFrame:
    """The side output: answers of queries that came later than the allowed lateness."""
    return answers.where("late").drop("late")


def start_inserts(index: CrackedBoxIndex, stream: DataFrame, checkpoint: str) -> StreamingQuery:
    """New objects (oid, x0, x1, ...) as a stream: each micro-batch is one more root leaf of the forest."""
    def batch(rows: DataFrame, number: int) -> None:
        index.insert(rows)

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def hits_per_window(answers: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    """(start, queries, hits) by tumbling or sliding windows of event time; streaming frames get a watermark first."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return answers.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("queries"), F.sum("n_hits").alias("hits")).select(F.col("w.start").alias("start"), "queries", "hits")


def late(stream: DataFrame, by: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", by)


def sessions(stream: DataFrame, gap: str, key: str) -> DataFrame:
    """(key, start, queries): bursts of queries of one user."""
    return stream.groupBy(key, F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("queries")).select(key, F.col("w.start").alias("start"), "queries")


def distinct_queries(stream: DataFrame, within: str = "1 hour") -> DataFrame:
    """Queries whose id was not seen within the watermark."""
    return stream.withWatermark("ts", within).dropDuplicatesWithinWatermark(["qid"])


def running_totals(answers: DataFrame, key: str) -> DataFrame:
    """(key, queries, hits) so far, kept as state: a row for each key that a micro-batch brought answers of.

    answers: a streaming frame with the key (bigint) and n_hits.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def add(group: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        queries, hits = state.get if state.exists else (0, 0)
        for f in frames:
            queries, hits = queries + len(f), hits + int(f["n_hits"].sum())
        state.update((queries, hits))
        yield pd.DataFrame({key: [group[0]], "queries": [queries], "hits": [hits]})

    return answers.groupBy(key).applyInPandasWithState(
        add, f"{key} bigint, queries bigint, hits bigint", "queries bigint, hits bigint", "update", GroupStateTimeout.NoTimeout
    )


def route(stream: DataFrame, leaves: DataFrame, d: int) -> DataFrame:
    """(ts, qid, leaf) of the leaves that each arriving query meets: the stream joined to the leaf directory."""
    low = lambda i, c: F.get("lo", F.lit(i)) <= F.coalesce(F.col(f"{c}_hi"), F.lit(float("inf")))
    high = lambda i, c: F.get("hi", F.lit(i)) >= F.coalesce(F.col(f"{c}_lo"), F.lit(float("-inf")))
    meet = F.lit(True)
    for i, c in enumerate(AXES[:d]):
        meet = meet & low(i, c) & high(i, c)
    return stream.join(broadcast_checked(leaves.select("leaf", "lo", "hi"), 500_000), meet).select("ts", "qid", "leaf")
