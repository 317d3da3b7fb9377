"""Union views and aggregate views over view deltas."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .algebra import SEQ, W, plus


class UnionView:
    """The bag union of views of one shape: its delta is the union of theirs, complete up to the least of their marks."""

    def __init__(self, pacers: list):
        self.pacers = pacers

    @property
    def hwm(self) -> int:
        return min(p.hwm for p in self.pacers)

    def run_until(self, t: int) -> None:
        for p in self.pacers:
            p.run_until(t)

    def rows(self) -> DataFrame:
        return plus(*[p.sink.rows() for p in self.pacers]).where(F.col(SEQ) <= self.hwm)


@dataclass(frozen=True)
class AggView:
    """Groups of a view: counts and sums from its delta alone; minima and maxima by recomputing groups that lost rows.

    sums: output name -> expression over the view's columns (integers or decimals, so that sums are exact);
    grouping: 'plain', 'rollup' or 'cube'.
    """

    keys: tuple[str, ...]
    sums: dict[str, str]
    grouping: str = "plain"

    def _grouped(self, df: DataFrame):  # noqa: ANN202
        return {"plain": df.groupBy, "rollup": df.rollup, "cube": df.cube}[self.grouping](*self.keys)

    def group_keys(self) -> list[str]:
        return [*self.keys, *(["grouping_id"] if self.grouping != "plain" else [])]

    def summary_delta(self, delta: DataFrame) -> DataFrame:
        """(keys, n, sums) of a slice of the view delta: what to add to each group. Zero rows are dropped."""
        sums = [F.coalesce(F.sum(F.expr(e) * F.col(W)), F.lit(0)).cast("long").alias(n) for n, e in self.sums.items()]
        out = self._grouped(delta).agg(*([F.grouping_id().alias("grouping_id")] if self.grouping != "plain" else []), F.sum(W).alias("n"), *sums)
        return out.where(" OR ".join(f"{c} <> 0" for c in ("n", *self.sums)))

    def merge(self, groups: DataFrame, change: DataFrame) -> DataFrame:
        """Groups after a change; a group without rows vanishes."""
        both = groups.unionByName(change)
        return both.groupBy(*self.group_keys()).agg(F.sum("n").alias("n"), *[F.sum(s).alias(s) for s in self.sums]).where("n <> 0")

    def averages(self, groups: DataFrame) -> DataFrame:
        return groups.select("*", *[(F.col(s) / F.col("n")).alias(f"avg_{s}") for s in self.sums])


def minmax_merge(old: DataFrame, keys: list[str], value: str, delta: DataFrame, state_after: DataFrame) -> DataFrame:
    """(keys, low, high) after a net delta. Groups that only gained rows merge; groups that lost some are recomputed from the view's
    new state, of which only those groups are read."""
    lost = delta.where(F.col(W) < 0).select(*keys).distinct()
    gained = delta.where(F.col(W) > 0).groupBy(*keys).agg(F.min(value).alias("low"), F.max(value).alias("high"))
    again = state_after.join(lost, keys, "left_semi").where(F.col(W) > 0).groupBy(*keys).agg(F.min(value).alias("low"), F.max(value).alias("high"))
    kept = old.unionByName(gained).join(lost, keys, "left_anti").groupBy(*keys).agg(F.min("low").alias("low"), F.max("high").alias("high"))
    return kept.unionByName(again)
