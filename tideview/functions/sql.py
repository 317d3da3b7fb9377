"""Functions for SQL users: fingerprints, signed medians, grids of commits, copies, and views over deltas."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.algebra import SEQ, W, net_effect, payload


def fingerprint(df: DataFrame) -> Column:
    """64-bit fingerprint of a payload, on built-in functions: the one to use in hot paths."""
    return F.xxhash64(*payload(df))


@F.pandas_udf(T.StringType())
def payload_fingerprint(text: pd.Series) -> pd.Series:
    """128-bit fingerprint of a payload as JSON text, the same in every system that has BLAKE2."""
    import hashlib

    return text.map(lambda t: None if t is None else hashlib.blake2b(t.encode("utf-8"), digest_size=16).hexdigest())


@F.pandas_udf(T.DoubleType())
def signed_median(value: pd.Series, weight: pd.Series) -> float:
    """Median of a bag given by values and signed copies; null for an empty bag."""
    net = pd.DataFrame({"v": value, "w": weight}).groupby("v")["w"].sum()
    net = net[net > 0].sort_index()
    if not len(net):
        return float("nan")
    half = (net.sum() - 1) / 2
    ends = net.cumsum().to_numpy()
    lo, hi = (net.index.to_numpy()[np.searchsorted(ends, k, "right")] for k in (int(np.floor(half)), int(np.ceil(half))))
    return float(lo + hi) / 2


class _CommitGrid:
    def eval(self, a: int, b: int, delta: int) -> Iterator[tuple[int, int]]:
        while a < b:
            yield a, min(b, a + delta)
            a += delta


class _ExpandWeight:
    def eval(self, row, w: int) -> Iterator[tuple[str, int]]:  # noqa: ANN001
        for i in range(max(0, w or 0)):
            yield str(row), i + 1


_long = T.LongType()
commit_grid = F.udtf(_CommitGrid, returnType=T.StructType([T.StructField("lo", _long), T.StructField("hi", _long)]))
expand_weight = F.udtf(_ExpandWeight, returnType=T.StructType([T.StructField("row", T.StringType()), T.StructField("copy_no", _long)]))


def register_sql(spark: SparkSession) -> None:
    """commit_grid(a, b, delta), expand_weight(row, w), payload_fingerprint(json), signed_median(value, weight)."""
    spark.udf.register("payload_fingerprint", payload_fingerprint)
    spark.udf.register("signed_median", signed_median)
    spark.udtf.register("commit_grid", commit_grid)
    spark.udtf.register("expand_weight", expand_weight)


def register_view(spark: SparkSession, name: str, start: DataFrame, delta: DataFrame):  # noqa: ANN201
    """Temporary views view_delta_<name> and, for any commit, view_<name>_asof_<seq>; gives the function that makes the latter."""
    delta.createOrReplaceTempView(f"view_delta_{name}")

    def as_of(seq: int) -> str:
        at = f"view_{name}_asof_{seq}"
        net_effect(start.unionByName(delta.where(F.col(SEQ) <= seq))).select(*payload(start), F.col(W).alias("copies")).createOrReplaceTempView(at)
        return at

    return as_of
