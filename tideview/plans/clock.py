"""When queries run: the newest closed commit is read before a query is planned, and the query reads up to it."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.algebra import SEQ, W
from ..sources.changelog import StoredLog
from ..sources.files import list_names


class CommitClock:
    """A fixed newest commit."""

    def __init__(self, now: int):
        self.now = now

    def closed(self) -> int:
        return self.now

    def pin(self) -> int:
        """The commit at which the next query runs."""
        return self.now


class ScriptedClock(CommitClock):
    """Updates go on while propagation runs: each query sees some more commits."""

    def __init__(self, start: int, steps: Iterable[int], last: int):
        super().__init__(start)
        self.steps, self.last = iter(steps), last

    def pin(self) -> int:
        at = self.now
        self.now = min(self.last, self.now + next(self.steps, 0))
        return at


class LogClock(CommitClock):
    """The least closed commit of some logs, read again for each query: no relation may lag behind a pin."""

    def __init__(self, logs):  # noqa: ANN001
        self.logs = logs

    def closed(self) -> int:
        for log in self.logs:
            getattr(log, "refresh", lambda: None)()
        return min(log.closed_seq() for log in self.logs)

    pin = closed


class MarkerTable:
    """Finds a query's own place in the commit order by a marker that is written with it and captured like any change.

    The marker is a row (txid, marker) in files; the transaction's number gets its place from the commits table; capture brings both into a stored
    log, at its own time. Only what that log shows counts, so whoever asks waits for capture.
    """

    def __init__(self, spark: SparkSession, root: str, captured: StoredLog):
        self.spark, self.root, self.captured = spark, root.rstrip("/"), captured

    def write(self, txid: int, marker: str) -> None:
        row = self.spark.createDataFrame([(txid, marker, 1)], f"txid long, marker string, {W} long")
        row.coalesce(1).write.mode("overwrite").parquet(f"{self.root}/markers/tx={txid}")

    def execute(self, txid: int, marker: str, run: Callable[[], object], timeout: float = 60.0, poll: float = 0.1) -> int:
        """Run a query with its marker as transaction txid and wait for the commit at which it is captured."""
        run()
        self.write(txid, marker)
        return self.await_seq(marker, timeout, poll)

    def await_seq(self, marker: str, timeout: float = 60.0, poll: float = 0.1) -> int:
        end = time.monotonic() + timeout
        while (found := self.seq_of(marker)) is None:
            if time.monotonic() > end:
                raise TimeoutError(f"marker {marker} was not captured within {timeout} s")
            time.sleep(poll)
        return found

    def seq_of(self, marker: str) -> int | None:
        self.captured.refresh()
        if not self.captured.extents():
            return None
        return self.captured.df.where(F.col("marker") == marker).agg(F.min(SEQ)).first()[0]

    def capture(self, commits: DataFrame) -> None:
        """One turn of the capture process: markers whose transaction has committed and that are not captured yet."""
        if not list_names(self.spark, f"{self.root}/markers"):
            return
        rows = self.spark.read.schema(f"txid long, marker string, {W} long").parquet(f"{self.root}/markers/*")
        known = rows.join(commits.select("txid", F.col("seq").alias(SEQ)), "txid").drop("txid")
        self.captured.refresh()
        if self.captured.extents():
            known = known.join(self.captured.df.select("marker"), "marker", "left_anti").select("marker", W, SEQ)
        if not known.isEmpty():
            self.captured.append(known.select("marker", W, SEQ))


class CommitLog:
    """commits(txid, seq, commit_ts): numbers inside, wall-clock times for users."""

    def __init__(self, commits: DataFrame):
        self.commits = commits

    def seq_at(self, ts) -> int | None:  # noqa: ANN001
        """The last commit at or before a time (several may share a time)."""
        return self.commits.where(F.col("commit_ts") <= F.lit(ts)).agg(F.max("seq")).first()[0]

    def ts_of(self, seq: int):  # noqa: ANN201
        return self.commits.where(F.col("seq") <= seq).agg(F.max_by("commit_ts", "seq")).first()[0]

    def seq_within(self, t: int, seconds: float, closed: int) -> int:
        """The last commit up to `closed` that is within so many seconds of the first one after t; `closed` if there is none."""
        later = self.commits.where((F.col("seq") > t) & (F.col("seq") <= closed))
        first = later.agg(F.min_by("commit_ts", "seq").alias("first_ts"))
        reach = F.col("first_ts") + F.make_dt_interval(secs=F.lit(seconds))
        return later.crossJoin(F.broadcast(first)).where(F.col("commit_ts") <= reach).agg(F.max("seq")).first()[0] or closed
