"""Operators around the methods: thin, lazy, and on built-in functions."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.control import ControlStore
from ..sources.files import bytes_under, delete_path
from .algebra import SEQ, W, payload


def append_bucketed(df: DataFrame, path: str, width: int = 64) -> None:
    """Append changes to files by commit bucket."""
    df.withColumn("__bucket", F.floor((F.col(SEQ) - 1) / width)).write.mode("append").partitionBy("__bucket").parquet(path)


def swap_version(df: DataFrame, path: str) -> int:
    """Write a new version and then point to it: readers see the old or the new one, and of two writers one fails. The version that was replaced
    stays for readers that have begun; older ones go."""
    control = ControlStore(df.sparkSession, f"{path}/control")
    document, version = control.load("current")
    folder = f"version={version + 1}-{uuid.uuid4().hex[:8]}"
    df.write.parquet(f"{path}/{folder}")
    control.put("current", {"folder": folder, "before": document.get("folder")}, version)
    if document.get("before"):
        delete_path(df.sparkSession, f"{path}/{document['before']}")
    return version + 1


def read_current(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/{ControlStore(spark, f'{path}/control').get('current')['folder']}")


def equi_join(left: DataFrame, right: DataFrame, on: list[str], hint: str | None = None) -> DataFrame:
    return left.join(right.hint(hint) if hint else right, on)


def broadcast_if_small(df: DataFrame, path: str, most_bytes: int = 64 << 20) -> DataFrame:
    """Broadcast hint if the table's files are small; else leave it to the planner."""
    return F.broadcast(df) if 0 < bytes_under(df.sparkSession, path) <= most_bytes else df


def theta_join(left: DataFrame, right: DataFrame, condition: Column) -> DataFrame:
    return left.join(right, condition)


def within(left: DataFrame, right: DataFrame, key: str, left_at: str, right_at: str, seconds: int) -> DataFrame:
    """Pairs of one key where right is after left by at most `seconds`. An equi-join on (key, time bin): left rows enter their bin and the next, so
    no key's rows all meet each other."""
    sec = lambda c: F.unix_timestamp(F.col(c).cast("timestamp"))
    l = left.withColumn("__bin", F.explode(F.array(F.floor(sec(left_at) / seconds), F.floor(sec(left_at) / seconds) + 1)))
    r = right.withColumn("__bin", F.floor(sec(right_at) / seconds)).withColumnRenamed(key, "__key")
    limit = F.col(left_at) + F.make_interval(secs=F.lit(seconds))
    return l.join(r, (l[key] == r["__key"]) & (l["__bin"] == r["__bin"]) & (F.col(right_at) > F.col(left_at)) & (F.col(right_at) <= limit)).drop("__bin", "__key")


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """left with the last `value` of right at or before each row, by one sort of both together."""
    both = left.withColumn("__side", F.lit(1)).withColumn(f"__{value}", F.lit(None).cast(right.schema[value].dataType))
    other = right.select(key, at, F.col(value).alias(f"__{value}"), F.lit(0).alias("__side"))
    w = Window.partitionBy(key).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0)
    return both.unionByName(other, allowMissingColumns=True).withColumn(value, F.last(f"__{value}", ignorenulls=True).over(w)).where("__side = 1").drop("__side", f"__{value}")


def touched(view: DataFrame, delta: DataFrame, keys: list[str]) -> DataFrame:
    return view.join(delta.select(*keys).distinct(), keys, "left_semi")


def weighted_sum(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.sum(F.col(value) * F.col(W)).alias("total"), F.sum(W).alias("n"))


def weighted_avg(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    return weighted_sum(df, keys, value).withColumn("mean", F.col("total") / F.col("n"))


def weighted_distinct(df: DataFrame, keys: list[str]) -> DataFrame:
    """Values that are there at least once."""
    return df.groupBy(*keys).agg(F.sum(W).alias(W)).where(F.col(W) > 0).drop(W)


def weighted_rollup(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    return df.rollup(*keys).agg(F.grouping_id().alias("grouping_id"), F.sum(F.col(value) * F.col(W)).alias("total"), F.sum(W).alias("n"))


def multiplicity_history(log: DataFrame) -> DataFrame:
    """Copies of each payload after each commit that changed it."""
    net = log.groupBy(*payload(log), SEQ).agg(F.sum(W).alias(W)).where(F.col(W) != 0)
    w = Window.partitionBy(*payload(log)).orderBy(SEQ).rowsBetween(Window.unboundedPreceding, 0)
    return net.withColumn("copies", F.sum(W).over(w))


def pair_updates(log: DataFrame, key: str, value: str) -> DataFrame:
    """Updates (old and new value of a key in one commit) out of deletions and insertions."""
    w = Window.partitionBy(key, SEQ).orderBy(W)
    both = log.where(F.col(SEQ) > 0).withColumn("old", F.lag(value).over(w)).withColumn("before", F.lag(W).over(w))
    return both.where((F.col(W) > 0) & (F.col("before") < 0)).select(key, SEQ, "old", F.col(value).alias("new"))


def top_view_rows(view: DataFrame, by: str, k: int) -> DataFrame:
    return view.orderBy(F.desc(by), *[c for c in view.columns if c != by]).limit(k)


def top_of_each(view: DataFrame, key: str, by: str, k: int) -> DataFrame:
    w = Window.partitionBy(key).orderBy(F.desc(by), *[c for c in view.columns if c not in (key, by)])
    return view.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def row_budget_intervals(log: DataFrame, budget: int) -> DataFrame:
    """Intervals of commits with about `budget` changes each. The running sum is over one row for each commit."""
    each = log.where(F.col(SEQ) > 0).groupBy(SEQ).agg(F.count("*").alias("n"))
    w = Window.orderBy(SEQ).rowsBetween(Window.unboundedPreceding, 0)
    placed = each.withColumn("slot", F.floor((F.sum("n").over(w) - 1) / budget))
    return placed.groupBy("slot").agg(F.min(SEQ).alias("first_seq"), F.max(SEQ).alias("last_seq"), F.sum("n").alias("changes"))


def commit_rate(events: DataFrame, kind: str, width: str, slide: str | None = None, at: str = "ts") -> DataFrame:
    """Changes per tumbling, sliding or session window of event time."""
    ts = F.col(at).cast("timestamp")
    slot = {"tumbling": lambda: F.window(ts, width), "sliding": lambda: F.window(ts, width, slide), "session": lambda: F.session_window(ts, width)}[kind]()
    return events.groupBy(slot.alias("slot")).agg(F.count("*").alias("n")).select(F.col("slot.start").alias("begin_ts"), F.col("slot.end").alias("end_ts"), "n")


def url_host(url: str) -> Column:
    return F.parse_url(F.col(url), F.lit("HOST"))


def json_k(props: str) -> Column:
    return F.get_json_object(props, "$.k").cast("long")


def dot(a: str, b: str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)


def commit_of(day: str | Column) -> Column:
    return F.greatest(F.lit(0), F.datediff(day, F.lit("1995-01-01").cast("date")) - 365).cast("long")


def day_of(seq: str | Column) -> Column:
    return F.date_add(F.lit("1995-01-01").cast("date"), (F.col(seq) if isinstance(seq, str) else seq).cast("int") + 365)
