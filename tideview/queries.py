"""The engine's queries on the given tables, by name, and their DuckDB SQL. Every method is held against the history join, which
joins complete logs and knows nothing of propagation."""

from __future__ import annotations

from collections.abc import Callable
from itertools import cycle

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import baselines, capture, ops
from .operators.viewdelta import AggApplier, MinMaxApplier, UnionDelta, ViewApplier, ViewDelta
from .operators.algebra import SEQ, W, bag_except, bag_intersect, bag_union, concat, expand_copies, mismatches, minus, negate, net_effect, plus, split
from .operators.summary import AggView, UnionView, minmax_merge
from .plans import views as V
from .plans.clock import CommitClock, CommitLog, ScriptedClock
from .plans.correct import Sink, delta_corrected
from .plans.ledger import cancellation_ratio, lag, physical, tunables
from .plans.pacing import CascadeView, FixedPolicy, RowBudgetPolicy, StaggeredPacer, TimePolicy, UniformPacer
from .plans.spec import BoundView, ViewSpec, delta_sql, history_join_sql, state_sql
from .plans.sync import delta_subset_expansion, delta_telescoped, query_counts
from .plans.term import whole
from .shared import shared_folder
from .sources.changelog import ChangeLog, StoredLog
from .sources.control import ControlStore
from .sources.fixtures import LAST, Catalog, load, log_sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def log_of(name: str) -> str:
    return log_sql(name, "duckdb")


def history(spec: ViewSpec) -> str:
    return history_join_sql(spec, log_of)


def shown(df: DataFrame) -> DataFrame:
    """Net by commit, with public names for weight and commit."""
    return net_effect(df, keep_seq=True).withColumnsRenamed({W: "cnt", SEQ: "seq"})


def state(df: DataFrame) -> DataFrame:
    out = df.groupBy(*[c for c in df.columns if c not in (W, SEQ)]).agg(F.sum(W).alias("cnt")).where("cnt <> 0")
    return out


def register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


def bind(spark: SparkSession, sf: str, spec: ViewSpec, **options: bool) -> BoundView:
    return BoundView(spec, Catalog(spark, sf), **options)


def busy(b: int, step: int = 7, last: int = LAST) -> ScriptedClock:
    """Commits go on while queries run: each query sees `step` more."""
    return ScriptedClock(b, cycle([step]), last)


# logs and their algebra

for _name in ("orders", "lineitem", "customer", "supplier", "part"):
    register(f"log_{_name}", f"SELECT * EXCLUDE (__w, __seq), __w AS cnt, __seq AS seq FROM ({log_of(_name)})")(lambda spark, sf, n=_name: Catalog(spark, sf)[n].df.withColumnsRenamed({W: "cnt", SEQ: "seq"}))

_ORDERS = log_of("orders")
_NET = "o_orderkey, o_custkey, o_orderstatus, o_cents"


def _orders_at(t: int) -> str:
    return f"SELECT {_NET}, CAST(sum(__w) AS BIGINT) AS cnt FROM ({_ORDERS}) WHERE __seq <= {t} GROUP BY {_NET} HAVING sum(__w) <> 0"


@register("window_orders", f"SELECT {_NET}, __w AS cnt, __seq AS seq FROM ({_ORDERS}) WHERE __seq > 400 AND __seq <= 460")
def window_orders(spark: SparkSession, sf: str) -> DataFrame:
    return Catalog(spark, sf)["orders"].window(400, 460).withColumnsRenamed({W: "cnt", SEQ: "seq"})


@register("asof_orders", _orders_at(1000))
def asof_orders(spark: SparkSession, sf: str) -> DataFrame:
    return Catalog(spark, sf)["orders"].as_of(1000).drop(SEQ).withColumnRenamed(W, "cnt")


@register("stored_asof_orders", _orders_at(1000))
def stored_asof_orders(spark: SparkSession, sf: str) -> DataFrame:
    """The same from files: a checkpoint and the buckets after it."""
    stored = StoredLog.create(spark, shared_folder(spark), Catalog(spark, sf)["orders"])
    stored.checkpoint(900)
    return stored.as_of(1000).drop(SEQ).withColumnRenamed(W, "cnt")


@register("reopened_asof_orders", _orders_at(1000))
def reopened_asof_orders(spark: SparkSession, sf: str) -> DataFrame:
    """The same after a checkpoint at 900, a vacuum up to it, and another process that opens the folder: its manifest says it all."""
    folder = shared_folder(spark)
    first = StoredLog.create(spark, folder, Catalog(spark, sf)["orders"])
    first.checkpoint(900)
    first.vacuum(900)
    return StoredLog(spark, folder, "orders").as_of(1000).drop(SEQ).withColumnRenamed(W, "cnt")


def stored(spark: SparkSession, sf: str, spec: ViewSpec, checkpoint: int) -> BoundView:
    """A view over stored logs, each with a checkpoint."""
    cat, known = Catalog(spark, sf), {}
    for _, name in spec.positions:
        if name not in known:
            known[name] = StoredLog.create(spark, f"{shared_folder(spark)}/{name}", cat[name])
            known[name].checkpoint(checkpoint)
    return BoundView(spec, known)


@register("net_effect_orders", f"SELECT {_NET}, CAST(sum(__w) AS BIGINT) AS cnt FROM ({_ORDERS}) GROUP BY {_NET} HAVING sum(__w) <> 0")
def net_effect_orders(spark: SparkSession, sf: str) -> DataFrame:
    return net_effect(Catalog(spark, sf)["orders"].df).drop(SEQ).withColumnRenamed(W, "cnt")


@register("negate_minus", f"SELECT {_NET}, CAST(sum(cnt) AS BIGINT) AS cnt FROM (({_orders_at(1000)}) UNION ALL (SELECT {_NET}, -cnt FROM ({_orders_at(900)}))) GROUP BY {_NET} HAVING sum(cnt) <> 0")
def negate_minus(spark: SparkSession, sf: str) -> DataFrame:
    log = Catalog(spark, sf)["orders"]
    return state(minus(log.as_of(1000), log.as_of(900)))


@register("phi_laws", "SELECT CAST(NULL AS VARCHAR) AS law, CAST(NULL AS BIGINT) AS cnt WHERE false")
def phi_laws(spark: SparkSession, sf: str) -> DataFrame:
    """Rows in which a law of the net effect does not hold: none."""
    cat = Catalog(spark, sf)
    x, y = cat["orders"].df, negate(cat["orders"].window(100, 1500))
    one = lambda df: df.select("o_custkey", W, SEQ)
    few = lambda df: df.where("o_orderstatus <> 'P'")
    c = cat["customer"].df.select("c_custkey", F.col(W).alias("w2"))
    joined = lambda df: df.join(c, df["o_custkey"] == c["c_custkey"]).withColumn(W, F.col(W) * F.col("w2")).drop("w2")
    laws = {"idempotent": (net_effect(net_effect(x)), net_effect(x)), "additive": (net_effect(plus(net_effect(x), net_effect(y))), net_effect(plus(x, y))), "project": (net_effect(one(net_effect(x))), net_effect(one(x))), "select": (few(net_effect(x)), net_effect(few(x))), "join": (net_effect(joined(net_effect(x))), net_effect(joined(x)))}
    return plus(*[net_effect(minus(a, b.select(a.columns))).select(F.lit(n).alias("law"), F.col(W).alias("cnt")) for n, (a, b) in laws.items()])


# propagation


def delta_query(name: str, spec: ViewSpec, a: int, b: int, timed: bool = True, **options: bool) -> Callable[[Callable[[BoundView], DataFrame]], Query]:
    """Register a method's net view delta (a, b], by commit, or from end to end if it is not timed. options: those of BoundView."""
    sql = delta_sql(history(spec), a, b)
    if not timed:
        names = ", ".join(spec.select)
        sql = f"SELECT {names}, CAST(sum(cnt) AS BIGINT) AS cnt FROM ({sql}) GROUP BY {names} HAVING sum(cnt) <> 0"

    def keep(f: Callable[[BoundView], DataFrame]) -> Query:
        def run(spark: SparkSession, sf: str) -> DataFrame:
            raw = f(bind(spark, sf, spec, **options))
            return shown(raw.where((F.col(SEQ) > a) & (F.col(SEQ) <= b))) if timed else state(raw)

        return register(name, sql)(run)

    return keep


def to_the_end(name: str, spec: ViewSpec, f: Callable[[BoundView, int], DataFrame]) -> None:
    """Register a method's delta of a view from 0 to the newest commit of its logs, read when the query runs."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        view = bind(spark, sf, spec)
        end = max(log.closed_seq() for log in view.logs)
        return shown(f(view, end).where((F.col(SEQ) > 0) & (F.col(SEQ) <= end)))

    register(name, f"SELECT * FROM ({history(spec)}) WHERE seq > 0")(run)


def corrected(view: BoundView, a: int, b: int, clock: CommitClock | None = None) -> DataFrame:
    sink = Sink(view, clock or CommitClock(b))
    delta_corrected(sink, whole(view.n), (a,) * view.n, b)
    return sink.rows()


def uniform(view: BoundView, a: int, b: int, width: int) -> DataFrame:
    pacer = UniformPacer(Sink(view, busy(b, last=max(LAST, b + 35))), a, FixedPolicy(width))
    pacer.run_until(b)
    return pacer.sink.rows()


def staggered(view: BoundView, a: int, b: int, widths: list[int], ownership: str = "auto", step: int = 7) -> DataFrame:
    pacer = StaggeredPacer(Sink(view, ScriptedClock(b, cycle([step]), b + 5 * step)), a, [FixedPolicy(w) for w in widths], ownership)
    pacer.run_until(b)
    return pacer.sink.rows()


delta_query("sync_subset_v2", V.V2, 0, 2200)(lambda v: delta_subset_expansion(v, 0, 2200))
delta_query("sync_subset_v3", V.V3, 400, 1000)(lambda v: delta_subset_expansion(v, 400, 1000))
delta_query("sync_subset_v4", V.V4, 1000, 1060)(lambda v: delta_subset_expansion(v, 1000, 1060))
delta_query("sync_telescoped_v2", V.V2, 0, 2200, timed=False)(lambda v: delta_telescoped(v, 0, 2200))
delta_query("sync_telescoped_v3", V.V3, 400, 1000, timed=False)(lambda v: delta_telescoped(v, 400, 1000))
delta_query("telescoped_timed_v2", V.V2, 0, 2200)(lambda v: delta_telescoped(v, 0, 2200, timed=True))
delta_query("telescoped_timed_v3", V.V3, 0, 2200)(lambda v: delta_telescoped(v, 0, 2200, timed=True))
delta_query("telescoped_timed_v4", V.V4, 0, 2200)(lambda v: delta_telescoped(v, 0, 2200, timed=True))
delta_query("corrected_v2", V.V2, 400, 460)(lambda v: corrected(v, 400, 460, busy(470)))
@register("corrected_stored_v3", delta_sql(history(V.V3), 400, 460))
def corrected_stored_v3(spark: SparkSession, sf: str) -> DataFrame:
    """Over stored logs with a checkpoint at the interval's beginning."""
    return shown(corrected(stored(spark, sf, V.V3, 400), 400, 460, busy(470)).where((F.col(SEQ) > 400) & (F.col(SEQ) <= 460)))


delta_query("corrected_small_v3", V.V3, 2000, 2010)(lambda v: corrected(v, 2000, 2010, busy(2010, 1, 2100)))
delta_query("corrected_v2_whole", V.V2, 0, 2200)(lambda v: corrected(v, 0, 2200))
delta_query("corrected_v3", V.V3, 400, 460)(lambda v: corrected(v, 400, 460, busy(470)))
delta_query("corrected_pinned_v3", V.V3, 0, 2200)(lambda v: corrected(v, 0, 2200))
delta_query("corrected_pinned_v4", V.V4, 1000, 1060)(lambda v: corrected(v, 1000, 1060))
delta_query("uniform_v2", V.V2, 400, 700)(lambda v: uniform(v, 400, 700, 100))
delta_query("uniform_v3", V.V3, 400, 460)(lambda v: uniform(v, 400, 460, 30))
delta_query("staggered_v2", V.V2, 400, 700)(lambda v: staggered(v, 400, 700, [50, 150]))
delta_query("staggered_v2_swapped", V.V2, 400, 700)(lambda v: staggered(v, 400, 700, [150, 50]))
delta_query("staggered_vector_v3", V.V3, 400, 460)(lambda v: staggered(v, 400, 460, [60, 60, 30], "vector"))
delta_query("staggered_vector_v4", V.V4, 1000, 1030)(lambda v: staggered(v, 1000, 1030, [15, 30, 30, 30], "vector"))
delta_query("staggered_boxes_v3", V.V3, 400, 430)(lambda v: staggered(v, 400, 430, [30, 30, 15], "boxes"))
delta_query("snowflake_v5", V.V5, 0, 2200)(lambda v: corrected(v, 0, 2200))
delta_query("corrected_v4", V.V4, 1000, 1060)(lambda v: corrected(v, 1000, 1060, busy(1070)))
# whole histories, while commits go on
to_the_end("corrected_v1", V.V1, lambda v, end: corrected(v, 0, end, busy(end, last=end + 35)))
to_the_end("selfjoin_v6", V.V6, lambda v, end: corrected(v, 0, end, busy(end, last=end + 35)))
to_the_end("uniform_v2_whole", V.V2, lambda v, end: uniform(v, 0, end, 200))
to_the_end("uniform_v3_whole", V.V3, lambda v, end: uniform(v, 0, end, 550))
to_the_end("staggered_v2_whole", V.V2, lambda v, end: staggered(v, 0, end, [800, 200]))
to_the_end("staggered_vector_v3_whole", V.V3, lambda v, end: staggered(v, 0, end, [2200, 1100, 550], "vector"))
to_the_end("staggered_boxes_v3_whole", V.V3, lambda v, end: staggered(v, 0, end, [1100, 1100, 1100], "boxes"))
to_the_end("cascade_v3_whole", V.V3, lambda v, end: cascaded(v, 0, end, [1100, 550]).window(0, end))
delta_query("labels_v7", V.V7, 0, 600)(lambda v: staggered(v, 0, 600, [200, 100], step=0))
# its rows grow with suppliers times customers; changes of columns that it does not show are most of the customers' log
delta_query("theta_v10", V.V10, 0, 2200, net_relations=True, net_changes=True, fans_out=True)(lambda v: corrected(v, 0, 2200))
delta_query("turns_v12", V.V12, 0, 450)(lambda v: corrected(v, 0, 450))
delta_query("pages_v13", V.V13, 0, 200)(lambda v: corrected(v, 0, 200))
delta_query("contains_v14", V.V14, 0, 400)(lambda v: corrected(v, 0, 400))
delta_query("per_commit_v2", V.V2, 400, 412)(lambda v: baselines.refresh_per_commit(v, 400, 412))
to_the_end("per_commit_v2_whole", V.V2, lambda v, end: baselines.refresh_per_commit(v, 0, end))
delta_query("row_budget_v2", V.V2, 400, 700)(lambda v: _row_budget(v))


def _row_budget(v: BoundView) -> DataFrame:
    pacer = StaggeredPacer(Sink(v, CommitClock(700)), 400, [RowBudgetPolicy(60), RowBudgetPolicy(2000)])
    pacer.run_until(700)
    return pacer.sink.rows()


_MICRO = "array_to_string(list_transform(embedding, lambda x: CAST(CAST(trunc(CAST(x AS DOUBLE) * 1000000) AS BIGINT) AS VARCHAR)), ' ')"


@register("array_v11", f"SELECT vec_id, lang, {_MICRO} AS micros, cnt, seq FROM ({delta_sql(history(V.V11), 0, 500)})")
def array_v11(spark: SparkSession, sf: str) -> DataFrame:
    """An array in the payload; all its elements are shown, in millionths."""
    net = shown(corrected(bind(spark, sf, V.V11), 0, 500))
    micros = F.array_join(F.transform("embedding", lambda x: (x.cast("double") * 1000000).cast("long").cast("string")), " ")
    return net.select("vec_id", "lang", micros.alias("micros"), "cnt", "seq")


def cascaded(v: BoundView, a: int, b: int, widths: list[int]) -> ChangeLog:
    """V3 as two levels of two positions."""
    known = {name: log for (_, name), log in zip(v.spec.positions, v.logs)}
    return CascadeView(list(V.CASCADE3), known, lambda view: Sink(view, CommitClock(b)), [FixedPolicy(w) for w in widths], t0=a).run_until(b)


@register("cascade_v3", delta_sql(history(V.V3), 400, 460))
def cascade_v3(spark: SparkSession, sf: str) -> DataFrame:
    return shown(cascaded(bind(spark, sf, V.V3), 400, 460, [60, 30]).window(400, 460))


@register("split_concat_v2", delta_sql(history(V.V2), 400, 700))
def split_concat_v2(spark: SparkSession, sf: str) -> DataFrame:
    v = bind(spark, sf, V.V2)
    first, _ = split(delta_subset_expansion(v, 400, 700), 550)
    return shown(concat(first, corrected(v, 550, 700)))


@register("history_v3", history(V.V3))
def history_v3(spark: SparkSession, sf: str) -> DataFrame:
    """The complete log of the view: its initial state and its delta from 0."""
    v = bind(spark, sf, V.V3)
    start = whole(3).evaluate(v, (0, 0, 0)).withColumn(SEQ, F.lit(0).cast("long"))
    return shown(plus(start, delta_telescoped(v, 0, LAST, timed=True)))


_U8 = " UNION ALL ".join(f"SELECT * FROM ({history(s)})" for s in V.V8)
_P2 = ", ".join(V.V2.select)


@register("union_v8", f"SELECT {_P2}, CAST(sum(cnt) AS BIGINT) AS cnt, seq FROM ({_U8}) WHERE seq > 400 AND seq <= 600 GROUP BY {_P2}, seq HAVING sum(cnt) <> 0")
def union_v8(spark: SparkSession, sf: str) -> DataFrame:
    cat = Catalog(spark, sf)
    both = UnionView([StaggeredPacer(Sink(BoundView(s, cat), CommitClock(600)), 400, [FixedPolicy(100), FixedPolicy(50 + 50 * i)]) for i, s in enumerate(V.V8)])
    both.run_until(600)
    return shown(both.rows())


# aggregates over V3

V9 = AggView(("c_mktsegment", "o_orderstatus"), {"cents": "l_cents"})


def _v3_state(v: BoundView, t: int) -> DataFrame:
    return whole(3).evaluate(v, (t,) * 3)


_V3H = history(V.V3)


@register("agg_v9", f"SELECT c_mktsegment, o_orderstatus, CAST(sum(cnt) AS BIGINT) AS n, CAST(sum(cnt * l_cents) AS BIGINT) AS cents FROM ({_V3H}) WHERE seq <= 460 GROUP BY 1, 2 HAVING sum(cnt) <> 0")
def agg_v9(spark: SparkSession, sf: str) -> DataFrame:
    """Groups at 400, moved to 460 by the summary of the view delta."""
    v = bind(spark, sf, V.V3)
    return V9.merge(V9.summary_delta(_v3_state(v, 400)), V9.summary_delta(delta_telescoped(v, 400, 460, timed=True)))


_DAYS = list(range(430, 521, 30))


@register("agg_daily_v9", " UNION ALL ".join(f"SELECT CAST({t} AS BIGINT) AS at_seq, c_mktsegment, CAST(sum(cnt) AS BIGINT) AS n, CAST(sum(cnt * l_cents) AS BIGINT) AS cents FROM ({_V3H}) WHERE seq <= {t} GROUP BY 2 HAVING sum(cnt) <> 0" for t in _DAYS))
def agg_daily_v9(spark: SparkSession, sf: str) -> DataFrame:
    """Results of every 30th commit from one delta, each commit's groups from those before it."""
    v, by = bind(spark, sf, V.V3), AggView(("c_mktsegment",), {"cents": "l_cents"})
    delta = delta_telescoped(v, 400, _DAYS[-1], timed=True)
    parts = by.summary_delta(_v3_state(v, 400)).withColumn("at_seq", F.lit(400).cast("long"))
    steps = delta.withColumn("at_seq", F.expr(f"cast(400 + 30 * ceil(({SEQ} - 400) / 30) as bigint)"))
    moved = steps.groupBy("at_seq", "c_mktsegment").agg(F.sum(W).alias("n"), F.sum(F.col("l_cents") * F.col(W)).alias("cents"))
    every = parts.unionByName(moved)
    days = spark.createDataFrame([(t,) for t in _DAYS], "day long")
    return every.join(F.broadcast(days), every["at_seq"] <= days["day"]).groupBy(F.col("day").alias("at_seq"), "c_mktsegment").agg(F.sum("n").alias("n"), F.sum("cents").alias("cents")).where("n <> 0")


@register("agg_minmax_v9", f"SELECT c_mktsegment, o_orderstatus, min(l_cents) AS low, max(l_cents) AS high FROM (SELECT c_mktsegment, o_orderstatus, o_orderkey, l_linenumber, l_cents FROM ({_V3H}) WHERE seq <= 460 GROUP BY ALL HAVING sum(cnt) > 0) GROUP BY 1, 2")
def agg_minmax_v9(spark: SparkSession, sf: str) -> DataFrame:
    v, keys = bind(spark, sf, V.V3), ["c_mktsegment", "o_orderstatus"]
    before = net_effect(_v3_state(v, 400))
    delta = net_effect(delta_telescoped(v, 400, 460, timed=True))
    old = before.groupBy(*keys).agg(F.min("l_cents").alias("low"), F.max("l_cents").alias("high"))
    return minmax_merge(old, keys, "l_cents", delta, net_effect(plus(before, delta)))


@register("rollup_v9", f"SELECT c_mktsegment, o_orderstatus, CAST(grouping_id(c_mktsegment, o_orderstatus) AS BIGINT) AS grouping_id, CAST(sum(cnt) AS BIGINT) AS n, CAST(sum(cnt * l_cents) AS BIGINT) AS cents FROM ({_V3H}) WHERE seq > 400 AND seq <= 1000 GROUP BY ROLLUP (c_mktsegment, o_orderstatus) HAVING sum(cnt) <> 0 OR sum(cnt * l_cents) <> 0")
def rollup_v9(spark: SparkSession, sf: str) -> DataFrame:
    return AggView(V9.keys, V9.sums, "rollup").summary_delta(delta_subset_expansion(bind(spark, sf, V.V3), 400, 1000))


# apply


def followed(spark: SparkSession, sf: str, spec: ViewSpec, commits: DataFrame | None = None, b: int = 0) -> tuple[ViewDelta, ViewApplier]:
    """A stored view delta whose clock stands at b, and the view that follows it."""
    root = shared_folder(spark)
    control = ControlStore(spark, f"{root}/control")
    control.register(spec.name, spec, root)
    delta = ViewDelta(bind(spark, sf, spec), CommitClock(b), spark, f"{root}/delta", control, commits=commits, together=True)
    return delta, ViewApplier(spark, delta, f"{root}/view", control)


def applied(spark: SparkSession, sf: str, spec: ViewSpec, a: int, b: int, target: int, back: int | None = None) -> DataFrame:
    """Materialize at a, propagate to b, apply to a target, and perhaps go back."""
    delta, view = followed(spark, sf, spec, b=b)
    view.materialize(a)
    UniformPacer(delta, a, FixedPolicy(b - a)).run_until(b)
    view.advance_to(target)
    if back is not None:
        view.rewind_to(back)
    return view.read().withColumnRenamed(W, "cnt")


def days(spark: SparkSession) -> CommitLog:
    """The fixtures' commits and their times: commit s is the end of the day s + 365 days after the first of 1995."""
    return CommitLog(spark.range(LAST + 1).select(F.col("id").alias("seq"), F.expr("timestampadd(HOUR, 23, timestampadd(DAY, cast(id as int) + 365, timestamp_ntz'1995-01-01 00:00:00'))").alias("commit_ts")))


@register("apply_v2_at_time", f"SELECT *, CAST((SELECT count(*) FROM ({history(V.V2)}) WHERE seq > 400 AND seq <= 460) AS BIGINT) AS timed FROM ({state_sql(V.V2, history(V.V2), 460)})")
def apply_v2_at_time(spark: SparkSession, sf: str) -> DataFrame:
    """The view as it was at noon of a day, propagated in intervals of 30 days of real time; and how many changes it took whose times lie in between."""
    log = days(spark)
    delta, view = followed(spark, sf, V.V2, log.commits, 500)
    view.materialize(400)
    UniformPacer(delta, 400, TimePolicy(log, 30 * 86400)).run_until(500)
    noon = log.ts_of(461).replace(hour=12)
    view.advance_to_time(log, noon)
    timed = net_effect(delta.window(400, 500, times=True).where((F.col("__ts") > F.lit(log.ts_of(400))) & (F.col("__ts") <= F.lit(noon))).drop("__ts"), keep_seq=True).count()
    return view.read().withColumnRenamed(W, "cnt").withColumn("timed", F.lit(timed).cast("long"))


class _Stop(Exception):
    pass


def interrupted(delta: ViewDelta, most: int, run: Callable[[ViewDelta], None]) -> bool:
    """Run, and die when so many new queries have been written and another is to begin; whether it died."""
    write, begun = delta.write, len(delta.terms)

    def dying(term, pin):  # noqa: ANN001, ANN202
        if len(delta.terms) - begun == most:
            raise _Stop
        return write(term, pin)

    delta.write = dying
    try:
        run(delta)
        return False
    except _Stop:
        return True


@register("restart_v2", delta_sql(history(V.V2), 400, 500))
def restart_v2(spark: SparkSession, sf: str) -> DataFrame:
    """Staggered propagation that dies after each single query and starts again, each time at a later commit."""
    root, v = shared_folder(spark), bind(spark, sf, V.V2)
    for life in range(100):
        delta = ViewDelta(v, CommitClock(500 + 11 * life), spark, f"{root}/delta", ControlStore(spark, f"{root}/control"))
        if not interrupted(delta, 1, lambda d: StaggeredPacer(d, 400, [FixedPolicy(100), FixedPolicy(50)]).run_until(500)):
            break
    return shown(delta.window(400, 500))


register("apply_v2_at_460", state_sql(V.V2, history(V.V2), 460))(lambda spark, sf: applied(spark, sf, V.V2, 400, 500, 460))
register("apply_v3_at_1000", state_sql(V.V3, history(V.V3), 1000))(lambda spark, sf: applied(spark, sf, V.V3, 940, 1010, 1000))
register("rewind_v2", state_sql(V.V2, history(V.V2), 430))(lambda spark, sf: applied(spark, sf, V.V2, 400, 500, 470, 430))
register("full_refresh_v2", state_sql(V.V2, history(V.V2), 1000))(lambda spark, sf: baselines.full_refresh(bind(spark, sf, V.V2), 1000).drop(SEQ).withColumnRenamed(W, "cnt"))
register("full_refresh_v3", state_sql(V.V3, history(V.V3), 1000))(lambda spark, sf: baselines.full_refresh(bind(spark, sf, V.V3), 1000).drop(SEQ).withColumnRenamed(W, "cnt"))


register("full_refresh_v3_at_2010", state_sql(V.V3, history(V.V3), 2010))(lambda spark, sf: baselines.full_refresh(bind(spark, sf, V.V3), 2010).drop(SEQ).withColumnRenamed(W, "cnt"))


@register("refresh_atomic_v2", state_sql(V.V2, history(V.V2), 460))
def refresh_atomic_v2(spark: SparkSession, sf: str) -> DataFrame:
    v = bind(spark, sf, V.V2)
    return baselines.refresh_atomic(v, baselines.full_refresh(v, 400), 400, 460).drop(SEQ).withColumnRenamed(W, "cnt")


@register("propagate_then_apply_v2", state_sql(V.V2, history(V.V2), 430))
def propagate_then_apply_v2(spark: SparkSession, sf: str) -> DataFrame:
    v = bind(spark, sf, V.V2)
    return baselines.propagate_then_apply(v, baselines.full_refresh(v, 400), 400, 460, 430).drop(SEQ).withColumnRenamed(W, "cnt")


@register("union_applied_v8", f"SELECT {_P2}, CAST(sum(cnt) AS BIGINT) AS cnt FROM ({_U8}) WHERE seq <= 460 GROUP BY {_P2} HAVING sum(cnt) <> 0")
def union_applied_v8(spark: SparkSession, sf: str) -> DataFrame:
    """A union view, kept by the deltas of its parts."""
    root, cat = shared_folder(spark), Catalog(spark, sf)
    control = ControlStore(spark, f"{root}/control")
    both = UnionDelta("v8", [ViewDelta(BoundView(s, cat), CommitClock(500), spark, f"{root}/{s.name}", control, together=True) for s in V.V8])
    view = ViewApplier(spark, both, f"{root}/view", control)
    view.materialize(400)
    for k, part in enumerate(both.parts):
        StaggeredPacer(part, 400, [FixedPolicy(100), FixedPolicy(50 + 50 * k)]).run_until(500)
    view.advance_to(460)
    return view.read().withColumnRenamed(W, "cnt")


@register("agg_applied_v9", " UNION ALL ".join(f"SELECT CAST({t} AS BIGINT) AS at_seq, c_mktsegment, o_orderstatus, CAST(sum(cnt) AS BIGINT) AS n, CAST(sum(cnt * l_cents) AS BIGINT) AS cents FROM ({_V3H}) WHERE seq <= {t} GROUP BY 2, 3 HAVING sum(cnt) <> 0" for t in _DAYS))
def agg_applied_v9(spark: SparkSession, sf: str) -> DataFrame:
    """Groups that are kept by the view delta, as they are at every 30th commit."""
    root = shared_folder(spark)
    control = ControlStore(spark, f"{root}/control")
    delta = ViewDelta(bind(spark, sf, V.V3), CommitClock(_DAYS[-1]), spark, f"{root}/delta", control, together=True)
    groups = AggApplier(spark, V9, delta, f"{root}/groups", control)
    groups.materialize(400)
    UniformPacer(delta, 400, FixedPolicy(_DAYS[-1] - 400)).run_until(_DAYS[-1])
    out = []
    for t in _DAYS:
        groups.advance_to(t)
        path = shared_folder(spark)  # results outlive the versions that they were read from
        groups.read().withColumn("at_seq", F.lit(t).cast("long")).write.parquet(path)
        out.append(spark.read.parquet(path))
    return plus(*out)


@register("minmax_applied_v9", " UNION ALL ".join(f"SELECT CAST({t} AS BIGINT) AS at_seq, c_mktsegment, o_orderstatus, min(l_cents) AS low, max(l_cents) AS high FROM (SELECT c_mktsegment, o_orderstatus, o_orderkey, l_linenumber, l_cents FROM ({_V3H}) WHERE seq <= {t} GROUP BY ALL HAVING sum(cnt) > 0) GROUP BY 2, 3" for t in (430, 460)))
def minmax_applied_v9(spark: SparkSession, sf: str) -> DataFrame:
    """Least and greatest value of each group, kept along with the view."""
    delta, view = followed(spark, sf, V.V3, b=460)
    view.materialize(400)
    UniformPacer(delta, 400, FixedPolicy(60)).run_until(460)
    extremes, out = MinMaxApplier(view, ["c_mktsegment", "o_orderstatus"], "l_cents", f"{view.root}_extremes"), []
    extremes.materialize()
    for t in (430, 460):
        extremes.advance_to(t)
        out.append(extremes.read().withColumn("at_seq", F.lit(t).cast("long")))
    return plus(*out)


_SLICES = [(400, 430), (430, 460), (460, 500)]


@register("apply_costs_v2", " UNION ALL ".join(f"SELECT CAST({a} AS BIGINT) AS from_seq, CAST({b} AS BIGINT) AS to_seq, count(*) AS slice_rows FROM (SELECT {_P2} FROM ({history(V.V2)}) WHERE seq > {a} AND seq <= {b} GROUP BY {_P2} HAVING sum(cnt) <> 0)" for a, b in _SLICES))
def apply_costs_v2(spark: SparkSession, sf: str) -> DataFrame:
    """What each apply writes: a slice's net rows. (Buckets and rows rewritten, and times, are in `ViewApplier.cost_rows`.)"""
    delta, view = followed(spark, sf, V.V2, b=500)
    view.materialize(400)
    UniformPacer(delta, 400, FixedPolicy(100)).run_until(500)
    for _, t in _SLICES:
        view.advance_to(t)
    return view.cost_rows().select("from_seq", "to_seq", "slice_rows")


@register("lag_v2", "SELECT CAST(k AS BIGINT) AS step, CAST(100 - 25 * k AS BIGINT) AS propagation, CAST(100 - 50 * ((k) // 2) AS BIGINT) AS apply FROM unnest(range(1, 5)) t(k)")
def lag_v2(spark: SparkSession, sf: str) -> DataFrame:
    """How far the view delta and the view are behind after each step of 25 commits, with an apply after every second one (C5)."""
    delta, view = followed(spark, sf, V.V2, b=500)
    view.materialize(400)
    pacer, rows = UniformPacer(delta, 400, FixedPolicy(25)), []
    for step in range(1, 5):
        pacer.step()
        if step % 2 == 0:
            view.advance_to(pacer.hwm)
        rows.append((step, *lag(500, pacer.hwm, view.mat).values()))
    return spark.createDataFrame(rows, "step long, propagation long, apply long")


# capture


def _changes(spark: SparkSession, sf: str) -> DataFrame:
    return load(spark, sf, "events").select(F.expr("event_id div 10").alias("txid"), "event_id", F.expr("cast(round(value * 100) as bigint)").alias("v_cents"), F.lit(1).cast("long").alias(W), F.col("event_id").alias("stmt"))


def _commits(changes: DataFrame, some: str = "txid % 11 <> 5") -> DataFrame:
    """Commit order is not the order of transaction numbers; a few have not committed."""
    return changes.select("txid").distinct().where(some).withColumn("seq", F.expr("1 + (txid * 7919) % 1000003"))


_CH = "(SELECT event_id // 10 AS txid, event_id, CAST(round(value * 100) AS BIGINT) AS v_cents FROM events)"
_CO = f"(SELECT txid, 1 + (txid * 7919) % 1000003 AS seq FROM (SELECT DISTINCT txid FROM {_CH}) WHERE txid % 11 <> 5)"


@register("capture_uow", f"SELECT event_id, v_cents, CAST(1 AS BIGINT) AS cnt, seq FROM {_CH} JOIN {_CO} USING (txid)")
def capture_uow(spark: SparkSession, sf: str) -> DataFrame:
    changes = _changes(spark, sf)
    return capture.capture_from_log(changes.drop("stmt"), _commits(changes)).withColumnsRenamed({W: "cnt", SEQ: "seq"})


@register("capture_inline", "SELECT event_id, CAST(round(value * 100) AS BIGINT) AS v_cents, CAST(1 AS BIGINT) AS cnt, event_id AS seq FROM events")
def capture_inline(spark: SparkSession, sf: str) -> DataFrame:
    return capture.capture_inline(_changes(spark, sf), "stmt").withColumnsRenamed({W: "cnt", SEQ: "seq"})


@register("capture_semi_relevant", f"SELECT txid, seq FROM {_CO} WHERE txid IN (SELECT txid FROM {_CH} WHERE v_cents % 3 = 0)")
def capture_semi_relevant(spark: SparkSession, sf: str) -> DataFrame:
    changes = _changes(spark, sf)
    return capture.relevant_commits(changes.where("v_cents % 3 = 0"), _commits(changes))


@register("capture_anti_orphans", f"SELECT txid, event_id FROM {_CH} WHERE txid NOT IN (SELECT txid FROM {_CO})")
def capture_anti_orphans(spark: SparkSession, sf: str) -> DataFrame:
    changes = _changes(spark, sf)
    return capture.orphans(changes, _commits(changes)).select("txid", "event_id")


@register("capture_snapshots", f"SELECT {_NET}, CAST(sum(cnt) AS BIGINT) AS cnt, CAST(460 AS BIGINT) AS seq FROM (({_orders_at(460)}) UNION ALL (SELECT {_NET}, -cnt FROM ({_orders_at(400)}))) GROUP BY {_NET} HAVING sum(cnt) <> 0")
def capture_snapshots(spark: SparkSession, sf: str) -> DataFrame:
    log = Catalog(spark, sf)["orders"]
    one = lambda t: expand_copies(log.as_of(t)).drop("copy_no")
    return capture.capture_from_snapshots(one(400), one(460), 460).withColumnsRenamed({W: "cnt", SEQ: "seq"})


@register("capture_footprint", f"SELECT n AS changed, CAST(1 AS DOUBLE) AS inline_in_transaction, r / n AS log_extra, c / n AS hook_extra FROM (SELECT count(*) AS n FROM {_CH} WHERE v_cents % 3 = 0), (SELECT count(*) AS r FROM {_CO} WHERE txid IN (SELECT txid FROM {_CH} WHERE v_cents % 3 = 0)), (SELECT count(*) AS c FROM {_CO})")
def capture_footprint(spark: SparkSession, sf: str) -> DataFrame:
    changes = _changes(spark, sf)
    return capture.capture_footprint(changes.where("v_cents % 3 = 0"), _commits(changes))


@register("seq_at_time", "SELECT p.event_id, coalesce(max(c.event_id), -1) AS last_click FROM events p LEFT JOIN events c ON c.event_type = 'click' AND c.user_id = p.user_id AND c.ts <= p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def seq_at_time(spark: SparkSession, sf: str) -> DataFrame:
    """As-of: the last commit at or before a time, here each purchase's last click of its user."""
    e = load(spark, sf, "events")
    clicks = e.where("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("last_click"))
    return ops.asof(e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), clicks, "user_id", "ts", "last_click").select("event_id", F.coalesce("last_click", F.lit(-1)).alias("last_click"))


# around the methods


@register("interval_join", "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL '1' HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def interval_join(spark: SparkSession, sf: str) -> DataFrame:
    e = load(spark, sf, "events")
    clicks = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts"), F.col("event_id").alias("click_id"))
    bought = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("buy_ts"), F.col("event_id").alias("purchase_id"))
    return ops.within(clicks, bought, "user_id", "click_ts", "buy_ts", 3600).select("click_id", "purchase_id")


@register("multiplicity_history", f"SELECT {_NET}, cnt, seq, CAST(sum(cnt) OVER (PARTITION BY {_NET} ORDER BY seq) AS BIGINT) AS copies FROM (SELECT {_NET}, CAST(sum(__w) AS BIGINT) AS cnt, __seq AS seq FROM ({_ORDERS}) GROUP BY {_NET}, __seq HAVING sum(__w) <> 0)")
def multiplicity_history(spark: SparkSession, sf: str) -> DataFrame:
    return ops.multiplicity_history(Catalog(spark, sf)["orders"].df).withColumnsRenamed({W: "cnt", SEQ: "seq"})


@register("pair_updates", f"SELECT n.c_custkey, n.__seq AS seq, o.c_mktsegment AS old, n.c_mktsegment AS new FROM ({log_of('customer')}) n JOIN ({log_of('customer')}) o ON n.c_custkey = o.c_custkey AND n.__seq = o.__seq AND n.__w = 1 AND o.__w = -1 WHERE n.__seq > 0")
def pair_updates(spark: SparkSession, sf: str) -> DataFrame:
    return ops.pair_updates(Catalog(spark, sf)["customer"].df, "c_custkey", "c_mktsegment").withColumnRenamed(SEQ, "seq")


_TUMBLE = "SELECT epoch_us(s) // 1000000 AS begin_s, CAST(count(*) AS BIGINT) AS n FROM (SELECT time_bucket(INTERVAL '1 hour', ts) AS s FROM events) GROUP BY 1"


def _seconds(df: DataFrame) -> DataFrame:
    return df.select(F.unix_timestamp("begin_ts").alias("begin_s"), "n")


@register("commit_rate_tumbling", _TUMBLE)
def commit_rate_tumbling(spark: SparkSession, sf: str) -> DataFrame:
    return _seconds(ops.commit_rate(load(spark, sf, "events").withColumn("ts", F.expr("cast(cast(ts as string) || 'Z' as timestamp)")), "tumbling", "1 hour"))


@register("commit_rate_sliding", "SELECT (epoch_us(s) // 1000000) - k * 1800 AS begin_s, CAST(count(*) AS BIGINT) AS n FROM (SELECT time_bucket(INTERVAL '30 minutes', ts) AS s, unnest([0, 1]) AS k FROM events) GROUP BY 1")
def commit_rate_sliding(spark: SparkSession, sf: str) -> DataFrame:
    return _seconds(ops.commit_rate(load(spark, sf, "events").withColumn("ts", F.expr("cast(cast(ts as string) || 'Z' as timestamp)")), "sliding", "1 hour", "30 minutes"))


@register("commit_rate_session", "SELECT min(epoch_us(ts)) // 1000000 AS begin_s, CAST(count(*) AS BIGINT) AS n FROM (SELECT ts, sum(fresh) OVER (ORDER BY ts) AS g FROM (SELECT ts, CASE WHEN ts - lag(ts) OVER (ORDER BY ts) < INTERVAL '10 minutes' THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY g")
def commit_rate_session(spark: SparkSession, sf: str) -> DataFrame:
    return _seconds(ops.commit_rate(load(spark, sf, "events").withColumn("ts", F.expr("cast(cast(ts as string) || 'Z' as timestamp)")), "session", "10 minutes"))


@register("topk_view", f"SELECT c_mktsegment, o_orderkey, l_linenumber, l_cents FROM (SELECT c_mktsegment, o_orderkey, o_orderstatus, l_linenumber, l_cents FROM ({_V3H}) WHERE seq <= 1000 GROUP BY ALL HAVING sum(cnt) > 0) GROUP BY ALL ORDER BY l_cents DESC, c_mktsegment, o_orderkey, l_linenumber LIMIT 20")
def topk_view(spark: SparkSession, sf: str) -> DataFrame:
    rows = baselines.full_refresh(bind(spark, sf, V.V3), 1000).where(F.col(W) > 0).select("c_mktsegment", "o_orderkey", "l_linenumber", "l_cents").distinct()
    return ops.top_view_rows(rows, "l_cents", 20)


@register("interval_plan_row_budget", f"SELECT CAST(floor((total - 1) / 500) AS BIGINT) AS slot, min(seq) AS first_seq, max(seq) AS last_seq, CAST(sum(n) AS BIGINT) AS changes FROM (SELECT seq, n, sum(n) OVER (ORDER BY seq) AS total FROM (SELECT __seq AS seq, count(*) AS n FROM ({_ORDERS}) WHERE __seq > 0 GROUP BY 1)) GROUP BY 1")
def interval_plan_row_budget(spark: SparkSession, sf: str) -> DataFrame:
    return ops.row_budget_intervals(Catalog(spark, sf)["orders"].df, 500)


def _bags(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    log = Catalog(spark, sf)["lineitem"]
    return tuple(net_effect(log.as_of(t, ["l_suppkey", "l_linenumber"])) for t in (900, 1000))


def _line_bag(t: int) -> str:
    return f"SELECT l_suppkey, l_linenumber, CAST(sum(__w) AS BIGINT) AS cnt FROM ({log_of('lineitem')}) WHERE __seq <= {t} GROUP BY 1, 2 HAVING sum(__w) <> 0"


_BAGS = f"({_line_bag(900)}) a FULL JOIN ({_line_bag(1000)}) b USING (l_suppkey, l_linenumber)"
for _op, _f, _e in (("union", bag_union, "coalesce(a.cnt, 0) + coalesce(b.cnt, 0)"), ("except", lambda a, b: bag_except(b, a), "coalesce(b.cnt, 0) - coalesce(a.cnt, 0)"), ("intersect", bag_intersect, "least(coalesce(a.cnt, 0), coalesce(b.cnt, 0))")):
    register(f"bag_{_op}", f"SELECT l_suppkey, l_linenumber, {_e} AS cnt FROM {_BAGS} WHERE {_e} > 0")(lambda spark, sf, f=_f: f(*_bags(spark, sf)).drop(SEQ).withColumnRenamed(W, "cnt"))


@register("expand_weight", f"SELECT l_suppkey, l_linenumber, unnest(range(1, cnt + 1)) AS copy_no FROM ({_line_bag(1000)}) WHERE cnt > 0")
def expand_weight(spark: SparkSession, sf: str) -> DataFrame:
    return expand_copies(_bags(spark, sf)[1])


@register("query_counts", " UNION ALL ".join(f"SELECT CAST({n} AS BIGINT) AS n, CAST({c['subset']} AS BIGINT) AS subset, CAST({c['telescoped']} AS BIGINT) AS telescoped, CAST({c['compensated']} AS BIGINT) AS compensated, CAST({c['pinned']} AS BIGINT) AS pinned" for n in range(1, 5) for c in [{"subset": 2**n - 1, "telescoped": n, "compensated": [1, 4, 15, 64][n - 1], "pinned": n * 2 ** (n - 1)}]))
def counted_queries(spark: SparkSession, sf: str) -> DataFrame:
    """Queries of one delta by method, counted in the ledger of views of one to four positions."""
    cat, rows = Catalog(spark, sf), []
    for spec in (V.V1, V.V2, V.V3, V.V4):
        ledger = baselines.compare_methods(BoundView(spec, cat), 400, 460)
        by: dict[str, int] = {}
        for r in ledger.rows:
            by[r.method] = by.get(r.method, 0) + 1
        rows.append((spec.n, by["subset"], by["telescoped"], by["compensated"], by["pinned"]))
        assert rows[-1][1:] == tuple(query_counts(spec.n).values())
    return spark.createDataFrame(rows, "n long, subset long, telescoped long, compensated long, pinned long")


@register("least_commit_ablation", "SELECT 'min' AS rule, true AS timed UNION ALL SELECT 'max', false")
def least_commit_ablation(spark: SparkSession, sf: str) -> DataFrame:
    """Whether subset expansion gives every part of V2's delta right, by the rule for commits."""
    v = bind(spark, sf, V.V2)
    truth = delta_telescoped(v, 400, 1000, timed=True)
    return spark.createDataFrame([(rule, mismatches(delta_subset_expansion(v, 400, 1000, rule), truth).isEmpty()) for rule in ("min", "max")], "rule string, timed boolean")


def wrong_intervals(v: BoundView, delta: DataFrame, grid: list[int]) -> DataFrame:
    """(lo, hi, wrong): rows by which the net effect of each sub-interval of a grid misses the difference of the two states; the states come from the
    view's own query, not from a propagation method. One aggregation for all intervals."""
    parts = []
    for i, lo in enumerate(grid):
        for hi in grid[i + 1 :]:
            tag = lambda df, w=1, lo=lo, hi=hi: df.select(F.lit(lo).cast("long").alias("lo"), F.lit(hi).cast("long").alias("hi"), *v.spec.select, (F.col(W) * w).alias(W))
            parts += [tag(delta.where((F.col(SEQ) > lo) & (F.col(SEQ) <= hi))), tag(whole(v.n).evaluate(v, (lo,) * v.n)), tag(whole(v.n).evaluate(v, (hi,) * v.n), -1)]
    return plus(*parts).groupBy("lo", "hi", *v.spec.select).agg(F.sum(W).alias(W)).where(F.col(W) != 0).groupBy("lo", "hi").agg(F.count("*").alias("wrong"))


_NO_INTERVAL = "SELECT CAST(NULL AS BIGINT) AS lo, CAST(NULL AS BIGINT) AS hi, CAST(NULL AS BIGINT) AS wrong WHERE false"


@register("check_intervals_v2", _NO_INTERVAL)
def check_intervals_v2(spark: SparkSession, sf: str) -> DataFrame:
    """Sub-intervals of a compensated delta whose net effect is not that between the two states: none."""
    v = bind(spark, sf, V.V2)
    return wrong_intervals(v, corrected(v, 400, 700, busy(700)), [400, 450, 560, 700])


@register("check_intervals_staggered_v2", _NO_INTERVAL)
def check_intervals_staggered_v2(spark: SparkSession, sf: str) -> DataFrame:
    v = bind(spark, sf, V.V2)
    return wrong_intervals(v, staggered(v, 400, 700, [50, 150]), [400, 520, 700])


@register("check_intervals_v3", _NO_INTERVAL)
def check_intervals_v3(spark: SparkSession, sf: str) -> DataFrame:
    v = bind(spark, sf, V.V3)
    return wrong_intervals(v, corrected(v, 400, 460, busy(470)), [400, 425, 460])


def executed(spark: SparkSession, sf: str, spec: ViewSpec, a: int, b: int, width: int, widths: list[int]) -> dict[str, tuple]:
    """Uniform and staggered propagation to the same mark, each query run and stored."""
    out = {}
    for method in ("uniform", "staggered"):
        root = shared_folder(spark)
        v = bind(spark, sf, spec)
        delta = ViewDelta(v, ScriptedClock(b, cycle([5]), b + 50), spark, f"{root}/delta", ControlStore(spark, f"{root}/control"), method=method)
        pacer = UniformPacer(delta, a, FixedPolicy(width)) if method == "uniform" else StaggeredPacer(delta, a, [FixedPolicy(w) for w in widths])
        pacer.run_until(b)
        out[method] = (delta, pacer)
    return out


@register("pacers_executed_v2", f"SELECT m AS method, net_rows, CAST(0 AS BIGINT) AS wrong, m = 'staggered' AS fewer_queries, tunables FROM (SELECT count(*) AS net_rows FROM ({history(V.V2)}) WHERE seq > 400 AND seq <= 700), (VALUES ('uniform', CAST(1 AS BIGINT)), ('staggered', CAST(2 AS BIGINT))) t(m, tunables)")
def pacers_executed_v2(spark: SparkSession, sf: str) -> DataFrame:
    """Both loops, run query by query: the same net delta, and fewer queries where the relation that changes little has long intervals."""
    done = executed(spark, sf, V.V2, 400, 700, 50, [300, 50])
    truth = delta_telescoped(bind(spark, sf, V.V2), 400, 700, timed=True)
    most = max(d.ledger.n_queries() for d, _ in done.values())
    rows = []
    for method, (delta, pacer) in done.items():
        net = shown(delta.window(400, 700))
        rows.append((method, net.count(), mismatches(delta.window(400, 700), truth).count(), delta.ledger.n_queries() < most, tunables(pacer)))
    return spark.createDataFrame(rows, "method string, net_rows long, wrong long, fewer_queries boolean, tunables long")


@register("ledger_executed_v2")
def ledger_executed_v2(spark: SparkSession, sf: str) -> DataFrame:
    """What the two loops cost, measured: queries, rows and copies that they wrote by kind, the corrections' share, copies written for one of the net
    effect, the widest interval, the mean delay, and time (C1-C3, C7, C8, C11)."""
    out = []
    for method, (delta, _) in executed(spark, sf, V.V2, 400, 700, 50, [300, 50]).items():
        raw = delta.window(400, 700)
        out.append(delta.ledger.measures(spark).withColumn("copies_for_one", F.lit(cancellation_ratio(raw, net_effect(raw, keep_seq=True)))))
    return plus(*out)


@register("ledger_physical_v3")
def ledger_physical_v3(spark: SparkSession, sf: str) -> DataFrame:
    """Scans and joins in the plans of one delta (400, 460]: query by query, together, telescoped; and of a full refresh (C12)."""
    v, rows = bind(spark, sf, V.V3), []
    sink = Sink(v, busy(470))
    delta_corrected(sink, whole(3), (400,) * 3, 460)
    for name, df in (("separate", sink.rows(together=False)), ("together", sink.rows()), ("telescoped", delta_telescoped(v, 400, 460, timed=True)), ("full_refresh", baselines.full_refresh(v, 460))):
        found = physical(df)
        rows.append((name, found["FileScan"], found["Exchange hashpartitioning"], found["BroadcastExchange"], found["SortMergeJoin"] + found["BroadcastHashJoin"]))
    return spark.createDataFrame(rows, "plan string, scans long, shuffles long, broadcasts long, joins long")


# signed aggregates and joins for users


@register("weighted_totals", f"SELECT o_orderstatus, CAST(sum(o_cents * __w) AS BIGINT) AS total, CAST(sum(__w) AS BIGINT) AS n, sum(o_cents * __w) / sum(__w) AS mean FROM ({_ORDERS}) GROUP BY 1 HAVING sum(__w) <> 0")
def weighted_totals(spark: SparkSession, sf: str) -> DataFrame:
    return ops.weighted_avg(Catalog(spark, sf)["orders"].df, ["o_orderstatus"], "o_cents").where("n <> 0")


@register("weighted_values", f"SELECT o_custkey FROM ({_ORDERS}) WHERE __seq <= 1000 GROUP BY 1 HAVING sum(__w) > 0")
def weighted_values(spark: SparkSession, sf: str) -> DataFrame:
    return ops.weighted_distinct(Catalog(spark, sf)["orders"].as_of(1000, ["o_custkey"]).drop(SEQ), ["o_custkey"])


@register("weighted_rollups", f"SELECT o_custkey, o_orderstatus, CAST(grouping_id(o_custkey, o_orderstatus) AS BIGINT) AS grouping_id, CAST(sum(o_cents * __w) AS BIGINT) AS total, CAST(sum(__w) AS BIGINT) AS n FROM ({_ORDERS}) GROUP BY ROLLUP (o_custkey, o_orderstatus)")
def weighted_rollups(spark: SparkSession, sf: str) -> DataFrame:
    return ops.weighted_rollup(Catalog(spark, sf)["orders"].df, ["o_custkey", "o_orderstatus"], "o_cents")


@register("json_values", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_values(spark: SparkSession, sf: str) -> DataFrame:
    return load(spark, sf, "events").select("event_id", ops.json_k("props").alias("k"))


@register("touched_v2", f"SELECT {_P2}, cnt FROM ({state_sql(V.V2, history(V.V2), 400)}) WHERE c_custkey IN (SELECT c_custkey FROM ({history(V.V2)}) WHERE seq > 400 AND seq <= 420)")
def touched_v2(spark: SparkSession, sf: str) -> DataFrame:
    """The view's rows whose key an interval touches."""
    v = bind(spark, sf, V.V2)
    return ops.touched(state(baselines.full_refresh(v, 400)), net_effect(delta_telescoped(v, 400, 420, timed=True), keep_seq=True), ["c_custkey"])


@register("equi_joined", "SELECT o_orderkey, c_mktsegment, n_name FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey")
def equi_joined(spark: SparkSession, sf: str) -> DataFrame:
    nation = ops.broadcast_if_small(load(spark, sf, "nation").withColumnRenamed("n_nationkey", "c_nationkey"), f"{sf}/nation.parquet")
    named = ops.equi_join(load(spark, sf, "customer"), nation, ["c_nationkey"]).withColumnRenamed("c_custkey", "o_custkey")
    return ops.equi_join(load(spark, sf, "orders"), named, ["o_custkey"]).select("o_orderkey", "c_mktsegment", "n_name")


@register("theta_joined", "SELECT s_suppkey, c_custkey FROM supplier JOIN customer ON s_nationkey = c_nationkey AND s_acctbal < c_acctbal")
def theta_joined(spark: SparkSession, sf: str) -> DataFrame:
    s, c = load(spark, sf, "supplier"), load(spark, sf, "customer")
    return ops.theta_join(s, c, (s["s_nationkey"] == c["c_nationkey"]) & (s["s_acctbal"] < c["c_acctbal"])).select("s_suppkey", "c_custkey")


@register("ledger_methods")
def ledger_methods(spark: SparkSession, sf: str) -> DataFrame:
    """Queries and their sizes by method for views of two to four positions, as of one delta."""
    cat, ledger = Catalog(spark, sf), None
    for spec in (V.V2, V.V3, V.V4):
        found = baselines.compare_methods(BoundView(spec, cat), 400, 460)
        ledger = found if ledger is None else ledger
        if found is not ledger:
            ledger.rows += found.rows
    return ledger.summary(spark)


@register("ledger_pacers_star")
def ledger_pacers_star(spark: SparkSession, sf: str) -> DataFrame:
    """One interval for all relations against short ones for facts and long ones for dimensions, on the star view."""
    ledger, _ = baselines.compare_pacers(bind(spark, sf, V.V4), 600, 50, [50, 100, 200, 200], start=400)
    return ledger.summary(spark)


@register("ledger_pacers_v2")
def ledger_pacers_v2(spark: SparkSession, sf: str) -> DataFrame:
    ledger, _ = baselines.compare_pacers(bind(spark, sf, V.V2), 1000, 50, [200, 50], start=400)
    return ledger.summary(spark)


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
