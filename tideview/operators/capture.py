"""Change capture: rows with transaction ids meet the commits that give them their order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .algebra import SEQ, W, negate, net_effect, plus


def capture_from_log(changes: DataFrame, commits: DataFrame) -> DataFrame:
    """Changes (txid, ..., __w) with the sequence number of their transaction's commit. The planner broadcasts commits if they
    are small. Changes of transactions that have not committed are left out."""
    return changes.join(commits.select("txid", F.col("seq").alias(SEQ)), "txid").drop("txid")


def capture_inline(changes: DataFrame, stamp: str) -> DataFrame:
    """Changes stamped when they are written, as triggers would: the order of statements, which need not be that of commits."""
    return changes.withColumn(SEQ, F.col(stamp).cast("long")).drop("txid", stamp)


def capture_with_commit_hook(transactions: DataFrame, first: int = 1, slot_seconds: int = 3600) -> DataFrame:
    """commits for all transactions, also those that touch no view: numbered as they commit, by (commit_ts, txid). Numbers are counted within slots of
    time, in parallel, and begin where the slots before end; only the slots (a row for each hour) are counted in one place. A
    transaction without a commit_ts has not committed."""
    done = transactions.where("commit_ts IS NOT NULL").select("txid", "commit_ts", F.floor(F.unix_timestamp("commit_ts") / slot_seconds).alias("slot"))
    sizes = done.groupBy("slot").agg(F.count("*").alias("n"))
    before = sizes.select("slot", (F.sum("n").over(Window.orderBy("slot")) - F.col("n")).alias("before"))
    place = F.row_number().over(Window.partitionBy("slot").orderBy("commit_ts", "txid"))
    return done.join(before, "slot").select("txid", "commit_ts", (F.col("before") + place + F.lit(first - 1)).cast("long").alias("seq"))


def relevant_commits(changes: DataFrame, commits: DataFrame) -> DataFrame:
    """Commits of transactions that changed something here."""
    return commits.join(changes.select("txid").distinct(), "txid", "left_semi")


def orphans(changes: DataFrame, commits: DataFrame) -> DataFrame:
    """Changes whose transaction has no commit yet."""
    return changes.join(commits, "txid", "left_anti")


def capture_from_snapshots(old: DataFrame, new: DataFrame, seq: int) -> DataFrame:
    """The net changes from one snapshot to the next, both without weights; one shuffle."""
    one = lambda df: df.withColumn(W, F.lit(1).cast("long")).withColumn(SEQ, F.lit(seq).cast("long"))
    return net_effect(plus(one(new), negate(one(old))), keep_seq=True)


def capture_footprint(changes: DataFrame, commits: DataFrame) -> DataFrame:
    """Rows written by each way of capture for each changed row (C9): inline writes the change in the writer's transaction;
    the log adds one commit record for a relevant transaction; the hook one for every transaction."""
    n = changes.agg(F.count("*").alias("changed"))
    r = relevant_commits(changes, commits).agg(F.count("*").alias("relevant"))
    c = commits.agg(F.count("*").alias("every"))
    ratio = lambda x: (x / F.greatest(F.col("changed"), F.lit(1))).cast("double")
    return n.crossJoin(r).crossJoin(c).select("changed", ratio(F.col("changed")).alias("inline_in_transaction"), ratio(F.col("relevant")).alias("log_extra"), ratio(F.col("every")).alias("hook_extra"))
