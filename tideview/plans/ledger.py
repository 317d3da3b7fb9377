"""Cost of propagation and apply: a row for each query, and the measures over them."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .term import Term

SCHEMA = "view string, method string, step int, kind string, sign int, shape string, widths array<long>, t_new long, t_exec long, rows_in long, rows_out long, weight long, wall_ms double"


@dataclass
class LedgerRow:
    view: str
    method: str
    step: int
    kind: str
    sign: int
    shape: str
    """D or R by position: changes or relation."""
    widths: list[int]
    t_new: int
    t_exec: int
    rows_in: int = 0
    rows_out: int | None = None
    weight: int | None = None
    wall_ms: float = 0.0


@dataclass
class Ledger:
    rows: list[LedgerRow] = field(default_factory=list)
    step: int = 0

    def record(self, view: str, method: str, term: Term, t_new: int, t_exec: int, **more) -> LedgerRow:  # noqa: ANN003
        shape = "".join("R" if o is None else "D" for o in term.operands)
        widths = [o.hi - o.lo for o in term.operands if o is not None]
        row = LedgerRow(view, method, self.step, term.kind, term.sign, shape, widths, t_new, t_exec, **more)
        self.rows.append(row)
        return row

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([tuple(asdict(r).values()) for r in self.rows], SCHEMA)

    def n_queries(self) -> int:
        return len(self.rows)

    def by_kind(self, spark: SparkSession) -> DataFrame:
        """Queries, their sizes and delay by view, method and kind (C1, C2, C11)."""
        return self.to_df(spark).groupBy("view", "method", "kind").agg(F.count("*").alias("n_queries"), F.avg("rows_in").alias("mean_rows_in"), F.max("rows_in").alias("max_rows_in"), F.sum("rows_out").alias("rows_out"), F.avg(F.col("t_exec") - F.col("t_new")).alias("delay"), F.max(F.array_max("widths")).alias("interval_width"), F.sum("wall_ms").alias("wall_ms"))

    def measures(self, spark: SparkSession) -> DataFrame:
        """By view and method, of queries that were run: how many, the largest, rows and copies written, the corrections' shares of
        queries and of rows, the widest interval, the mean delay in commits, time (C1-C3, C8, C11)."""
        fix = F.col("kind") == "correction"
        rows = F.greatest(F.sum("rows_out"), F.lit(1))
        return self.to_df(spark).groupBy("view", "method").agg(
            F.count("*").alias("n_queries"), F.max("rows_in").alias("max_rows_in"), F.sum("rows_out").alias("rows_out"), F.sum("weight").alias("copies"), F.avg(fix.cast("int")).alias("correction_share"),
            (F.coalesce(F.sum(F.when(fix, F.col("rows_out"))), F.lit(0)) / rows).alias("correction_row_share"), F.max(F.array_max("widths")).alias("widest"), F.avg(F.col("t_exec") - F.col("t_new")).alias("delay"), F.sum("wall_ms").alias("wall_ms"),
        )

    def summary(self, spark: SparkSession) -> DataFrame:
        """By view and method: queries, largest query, and the corrections' share of queries and rows (C1, C2, C8)."""
        fix = F.col("kind") == "correction"
        return self.to_df(spark).groupBy("view", "method").agg(F.count("*").alias("n_queries"), F.max("rows_in").alias("max_rows_in"), F.avg(fix.cast("int")).alias("correction_share"), (F.sum(F.when(fix, F.col("rows_out"))) / F.sum("rows_out")).alias("correction_row_share"))


def cancellation_ratio(raw: DataFrame, net: DataFrame) -> float:
    """Copies written to a view delta for each copy of its net effect (C7)."""
    size = lambda df: df.agg(F.sum(F.abs("__w"))).first()[0] or 0
    return size(raw) / max(1, size(net))


def lag(closed: int, hwm: int, mat: int) -> dict[str, int]:
    """How far the view delta, and the view, are behind the newest closed commit (C5)."""
    return {"propagation": closed - hwm, "apply": closed - mat}


def physical(df: DataFrame) -> dict[str, int]:
    """Scans, exchanges, joins and broadcasts of a frame's plan before it runs (C12)."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {n: text.count(n) for n in ("FileScan", "Exchange hashpartitioning", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "NestedLoop")}


def tunables(pacer) -> int:  # noqa: ANN001
    """Interval lengths that can be chosen (C4): one of a uniform loop, one for each relation of a staggered one."""
    return len(getattr(pacer, "policies", [None]))
