"""Signed bags: frames with a weight column `__w` and a commit column `__seq`."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

W, SEQ = "__w", "__seq"


def payload(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c not in (W, SEQ)]


def plus(*frames: DataFrame) -> DataFrame:
    """Multiset union of signed bags; no shuffle."""
    return reduce(lambda a, b: a.unionByName(b), frames)


def negate(df: DataFrame) -> DataFrame:
    return df.withColumn(W, -F.col(W))


def minus(x: DataFrame, y: DataFrame) -> DataFrame:
    return plus(x, negate(y))


def net_effect(df: DataFrame, keep_seq: bool = False) -> DataFrame:
    """Sum the weights of equal payloads and drop zeros: the smallest bag of the same meaning. The commit becomes null, or with
    keep_seq stays a part of the key, which is the canonical form of a change log. Nulls in a payload are equal."""
    keys = payload(df) + ([SEQ] if keep_seq else [])
    net = df.groupBy(*keys).agg(F.sum(W).alias(W)).where(F.col(W) != 0)
    return net if keep_seq else net.withColumn(SEQ, F.lit(None).cast("long"))


def bag_equal(x: DataFrame, y: DataFrame, keep_seq: bool = False) -> bool:
    """Whether two signed bags have the same net effect; one shuffle, no sort."""
    return net_effect(minus(x, y.select(x.columns)), keep_seq).isEmpty()


def mismatches(x: DataFrame, y: DataFrame) -> DataFrame:
    """(payload, commit) rows in which two logs differ."""
    return net_effect(minus(x, y.select(x.columns)), keep_seq=True)


def bag_union(x: DataFrame, y: DataFrame) -> DataFrame:
    return net_effect(plus(x, y))


def bag_except(x: DataFrame, y: DataFrame) -> DataFrame:
    """Copies of x that y does not have: max(0, x - y) for each payload."""
    return net_effect(minus(x, y)).where(F.col(W) > 0)


def bag_intersect(x: DataFrame, y: DataFrame) -> DataFrame:
    """min(x, y) copies of each payload, in one pass over both."""
    tagged = x.select(*payload(x), F.col(W).alias("__a"), F.lit(0).cast("long").alias("__b")).unionByName(y.select(*payload(x), F.lit(0).cast("long").alias("__a"), F.col(W).alias("__b")))
    both = tagged.groupBy(*payload(x)).agg(F.least(F.sum("__a"), F.sum("__b")).alias(W)).where(F.col(W) > 0)
    return both.withColumn(SEQ, F.lit(None).cast("long"))


def expand_copies(df: DataFrame) -> DataFrame:
    """One row for each copy of a net bag; negative weights are an error of the caller and give none."""
    return df.where(F.col(W) > 0).select(*payload(df), F.explode(F.sequence(F.lit(1).cast("long"), F.col(W))).alias("copy_no"))


def split(delta: DataFrame, at: int) -> tuple[DataFrame, DataFrame]:
    """A timed delta up to a commit, and after it; both are timed."""
    return delta.where(F.col(SEQ) <= at), delta.where(F.col(SEQ) > at)


def concat(first: DataFrame, second: DataFrame) -> DataFrame:
    """Timed deltas of (a, b] and (b, c] make one of (a, c]."""
    return plus(first, second)
