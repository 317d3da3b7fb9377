"""Capture and propagation as streams."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from ..operators.algebra import SEQ, W
from ..sources.changelog import StoredLog


def load_stream(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 16) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def close_commits(changes: DataFrame, commits: DataFrame, delay: str) -> DataFrame:
    """Changes (txid, op_no, change_ts, ...) joined with commits (txid, seq, commit_ts) that may come later or earlier, within `delay`. A change that
    arrives twice (same transaction and operation number) counts once. State is bounded by the watermarks."""
    once = changes.withWatermark("change_ts", delay).dropDuplicatesWithinWatermark(["txid", "op_no"])
    known = commits.withWatermark("commit_ts", delay).withColumnRenamed("txid", "commit_txid")
    near = F.expr(f"txid = commit_txid AND commit_ts >= change_ts - INTERVAL {delay} AND commit_ts <= change_ts + INTERVAL {delay}")
    return once.join(known, near).withColumn(SEQ, F.col("seq")).drop("commit_txid", "commit_ts", "seq", "txid", "op_no", "change_ts")


def append_and_pace(stream: DataFrame, log: StoredLog, pacer_step: Callable[[int], None], checkpoint: str, late: Callable[[DataFrame], None] | None = None, open_commits: int = 0) -> StreamingQuery:
    """Each batch is appended to the log, and propagation may take a step up to the newest closed commit.

    open_commits: changes of this many commits behind the newest may still come (a commit may be split over batches, and commit records may come out of
    order); the log is closed up to there only. Changes of commits that are closed already would make finished deltas wrong: they go to
    `late`. A batch is an append of its own name in the log's manifest, so one that runs again, in this process or another, appends nothing twice;
    `late` may then see its rows again.
    """
    stream_id = hashlib.sha256(checkpoint.encode()).hexdigest()[:8]

    def batch(df: DataFrame, batch_id: int) -> None:
        log.refresh()
        part = f"batch-{stream_id}-{batch_id}"
        if part not in log.manifest.get("parts", {}):
            closed = log.manifest.get("closed", -1)
            df = df.persist()
            try:
                if late:
                    late(df.where(F.col(SEQ) <= closed))
                fresh = df.where(F.col(SEQ) > closed)
                newest = fresh.agg(F.max(SEQ)).first()[0]
                if newest is None:
                    return
                log.append(fresh, part, max(closed, newest - open_commits, max((hi for _, _, hi in log.extents().values()), default=-1) - open_commits))
            finally:
                df.unpersist()
        pacer_step(log.closed_seq())

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class _Copies(StatefulProcessor):
    """Running number of copies for each key."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.copies = handle.getValueState("copies", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:  # noqa: ANN001, N802
        n = self.copies.get()[0] if self.copies.exists() else 0
        for df in rows:
            n += int(df["change"].sum())
        self.copies.update((n,))
        yield pd.DataFrame({"key": [str(key[0])], "copies": [n], "sound": [n >= 0]})

    def close(self) -> None:
        pass


def running_multiplicity(changes: DataFrame, key: str) -> DataFrame:
    """(key, copies, sound) after each batch; a key with fewer than no copies means a corrupt log. State is one number a key."""
    return changes.select(F.col(key).cast("string").alias("key"), F.col(W).alias("change")).groupBy("key").transformWithStateInPandas(_Copies(), "key string, copies long, sound boolean", "Update", "None")


def commit_rate_stream(changes: DataFrame, at: str, width: str, slide: str | None, delay: str) -> DataFrame:
    """Changes per window of event time, as a stream."""
    slot = F.window(at, width, slide) if slide else F.window(at, width)
    return changes.withWatermark(at, delay).groupBy(slot.alias("slot")).agg(F.count("*").alias("n")).select(F.col("slot.start").alias("begin_ts"), F.col("slot.end").alias("end_ts"), "n")
