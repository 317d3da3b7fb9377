"""The situations that the methods are made for, re-expressed on the given tables: run_workload(id, spark, sf_dir) -> DataFrame."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import baselines, capture
from .operators.algebra import SEQ, W, mismatches, negate, net_effect, plus
from .operators.viewdelta import ViewApplier, ViewDelta
from .plans import views as V
from .plans.clock import CommitClock, ScriptedClock
from .plans.correct import Sink, delta_corrected
from .plans.pacing import FixedPolicy, StaggeredPacer, UniformPacer
from .plans.spec import BoundView, ViewSpec, delta_sql, history_join_sql
from .plans.term import whole
from .queries import applied, bind, queries, shown
from .shared import shared_folder
from .sources.changelog import ChangeLog, StoredLog
from .sources.control import ControlStore
from .sources.fixtures import LAST, Catalog, load
from .streaming import capture as capture_stream


def _tiny(spark: SparkSession, one: list, two: list) -> BoundView:
    logs = {n: ChangeLog(spark.createDataFrame(rows, f"k string, {W} long, {SEQ} long"), n) for n, rows in (("r1", one), ("r2", two))}
    return BoundView(ViewSpec("tiny", (("a", "r1"), ("b", "r2")), {"k": "a.k"}, ("a.k = b.k",)), logs)


def late_decision(spark: SparkSession, sf: str) -> DataFrame:
    """W1. The view stands at 400 and the log at 2100 when somebody wants the state of 460."""
    return applied(spark, sf, V.V2, 400, 500, 460)


def daily_results(spark: SparkSession, sf: str) -> DataFrame:
    """W2. Revenue by segment and status at every 30th commit: groups that are kept, moved by applying the delta at each of them."""
    return queries()["agg_applied_v9"](spark, sf)


def delete_meets_delete(spark: SparkSession, sf: str) -> DataFrame:
    """W3. Two rows that join are deleted at 3 and 6: the result vanishes at 3."""
    sink = Sink(_tiny(spark, [("x", 1, 0), ("x", -1, 3)], [("x", 1, 0), ("x", -1, 6)]), CommitClock(9))
    delta_corrected(sink, whole(2), (0, 0), 8)
    return shown(sink.rows())


def insert_meets_insert(spark: SparkSession, sf: str) -> DataFrame:
    """W4. Two rows that join are inserted at 3 and 6: the result appears at 6."""
    sink = Sink(_tiny(spark, [("x", 1, 3)], [("x", 1, 6)]), CommitClock(9))
    delta_corrected(sink, whole(2), (0, 0), 8)
    return shown(sink.rows())


def _delta(spark: SparkSession, sf: str, spec: ViewSpec, clock: CommitClock, **options) -> ViewDelta:  # noqa: ANN003
    root = shared_folder(spark)
    return ViewDelta(bind(spark, sf, spec), clock, spark, f"{root}/delta", ControlStore(spark, f"{root}/control"), **options)


def wrong_rows(delta: ViewDelta, sf: str, a: int, b: int) -> int:
    """Rows by which a stored delta misses the history join."""
    return check_timed_delta(delta.view, delta.window(a, b), a, b).count()


def plane(spark: SparkSession, sf: str) -> DataFrame:
    """W5. The rectangles of one delta of two relations, run one by one while commits go on, with what each wrote; `wrong` is by how many rows
    their sum misses the history join."""
    delta = _delta(spark, sf, V.V2, ScriptedClock(470, iter(range(3, 99)), LAST))
    delta_corrected(delta, whole(2), (400, 400), 460, skip_empty=False)
    return delta.ledger.to_df(spark).withColumn("wrong", F.lit(wrong_rows(delta, sf, 400, 460)))


def three_uniform_steps(spark: SparkSession, sf: str) -> DataFrame:
    """W6. Three intervals of 100 commits, run query by query."""
    delta = _delta(spark, sf, V.V2, ScriptedClock(700, iter([9] * 99), 760))
    UniformPacer(delta, 400, FixedPolicy(100)).run_until(700)
    return delta.ledger.to_df(spark).withColumn("wrong", F.lit(wrong_rows(delta, sf, 400, 700)))


def two_widths(spark: SparkSession, sf: str) -> DataFrame:
    """W7. The steps, and the mark after each, of two relations with intervals of their own."""
    delta = _delta(spark, sf, V.V2, ScriptedClock(700, iter([5] * 99), 800))
    pacer = StaggeredPacer(delta, 400, [FixedPolicy(50), FixedPolicy(150)])
    pacer.run_until(700)
    steps = spark.createDataFrame([(k, *t) for k, t in enumerate(pacer.trace)], "step long, position long, lo long, hi long, ran long, hwm long")
    return steps.withColumn("wrong", F.lit(wrong_rows(delta, sf, 400, 700)))


def star(spark: SparkSession, sf: str) -> DataFrame:
    """W8. Short intervals for facts and long ones for dimensions, against one interval for all, run query by query: the measures of both."""
    out = []
    for method in ("uniform", "staggered"):
        delta = _delta(spark, sf, V.V4, CommitClock(600), method=method)
        pacer = UniformPacer(delta, 400, FixedPolicy(50)) if method == "uniform" else StaggeredPacer(delta, 400, [FixedPolicy(w) for w in (50, 100, 200, 200)])
        pacer.run_until(600)
        out.append(delta.ledger.measures(spark).withColumn("wrong", F.lit(wrong_rows(delta, sf, 400, 600))))
    return out[0].unionByName(out[1])


def growth(spark: SparkSession, sf: str) -> DataFrame:
    """W9. Queries of a delta by the number of relations."""
    return queries()["query_counts"](spark, sf)


def busy_updates(spark: SparkSession, sf: str) -> DataFrame:
    """W10. Rows in which deltas made under different schedules of commits differ: none."""
    v, deltas = bind(spark, sf, V.V2), []
    for step in (0, 3, 50):
        sink = Sink(v, ScriptedClock(470, iter([step] * 99), LAST))
        delta_corrected(sink, whole(2), (400, 400), 460)
        deltas.append(sink.rows())
    return mismatches(deltas[0], deltas[1]).unionByName(mismatches(deltas[1], deltas[2]))


def suspended(spark: SparkSession, sf: str) -> DataFrame:
    """W11. Propagation is asked to pause after two steps: it stays at its mark, apply goes on to it and not beyond; then apply is asked to
    pause, and propagation goes on. Rows of (mark, mat, moved_on, wrong)."""
    root, rows = shared_folder(spark), []
    control = ControlStore(spark, f"{root}/control")
    delta = ViewDelta(bind(spark, sf, V.V2), CommitClock(LAST), spark, f"{root}/delta", control, together=True)
    view = ViewApplier(spark, delta, f"{root}/view", control)
    view.materialize(400)
    pacer = UniformPacer(delta, 400, FixedPolicy(30))

    def note() -> None:
        truth = baselines.full_refresh(delta.view, view.mat).drop(SEQ)
        wrong = net_effect(plus(view.read(), negate(truth)).withColumn(SEQ, F.lit(None).cast("long"))).count()
        rows.append((pacer.hwm, view.mat, wrong))

    pacer.step()
    pacer.step()
    control.pause(delta.name, "propagate")
    pacer.run_until(700)
    view.advance_to(delta.hwm())
    note()
    control.resume(delta.name, "propagate")
    control.pause(view.name, "apply")
    pacer.step()
    view.advance_to(delta.hwm())
    note()
    control.resume(view.name, "apply")
    view.advance_to(delta.hwm())
    note()
    return spark.createDataFrame(rows, "mark long, mat long, wrong long")


def late_commits(spark: SparkSession, sf: str) -> DataFrame:
    """W12. Commit records come after the changes and out of order, in batches of a stream. Rows by which the log that it leaves misses the one that a batch
    join gives: none."""
    root = shared_folder(spark)
    changes = load(spark, sf, "events").select(F.expr("event_id div 10").alias("txid"), F.col("event_id").alias("op_no"), F.expr("timestampadd(SECOND, cast(event_id as int), timestamp'2024-01-01 00:00:00')").alias("change_ts"), F.expr("cast(round(value * 100) as bigint)").alias("v_cents"), F.lit(1).cast("long").alias(W))
    commits = changes.select("txid").distinct().select("txid", F.expr("1 + (txid * 7919) % 1000003").alias("seq"), F.expr("timestampadd(SECOND, cast(txid * 10 + (txid * 37) % 50 as int), timestamp'2024-01-01 00:00:00')").alias("commit_ts"))
    changes.repartition(4, "txid").write.parquet(f"{root}/changes")
    commits.repartition(3, F.xxhash64("seq")).write.parquet(f"{root}/commits")
    c = capture_stream.load_stream(spark, f"{root}/changes", changes.schema, 2)
    m = capture_stream.load_stream(spark, f"{root}/commits", commits.schema, 1)
    log = StoredLog(spark, f"{root}/log", "events")
    q = capture_stream.append_and_pace(capture_stream.close_commits(c, m, "2 hours"), log, lambda closed: None, f"{root}/ck", open_commits=1_000_003)
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    return mismatches(log.df, capture.capture_from_log(changes.select("txid", "v_cents", W), commits.select("txid", "seq")))


def every_interval(spark: SparkSession, sf: str) -> DataFrame:
    """W13. Sub-intervals that are wrong, of two and of three relations, also under the staggered loop: none."""
    return plus(*[queries()[f"check_intervals_{n}"](spark, sf) for n in ("v2", "staggered_v2", "v3")])


def many_views(spark: SparkSession, sf: str) -> DataFrame:
    """W14. Several views over the same logs, each propagated by itself: queries, what they wrote, rows that are wrong."""
    cat, rows = Catalog(spark, sf), []
    for spec in (V.V2, V.V3, V.V4, V.V5):
        root = shared_folder(spark)
        delta = ViewDelta(BoundView(spec, cat), CommitClock(460), spark, f"{root}/delta", ControlStore(spark, f"{root}/control"), together=True)
        UniformPacer(delta, 400, FixedPolicy(60)).run_until(460)
        rows.append((spec.name, spec.n, delta.ledger.n_queries(), sum(m["rows"] for m in delta.terms.values()), wrong_rows(delta, sf, 400, 460)))
    return spark.createDataFrame(rows, "view string, relations long, n_queries long, rows_out long, wrong long")


def check_timed_delta(view: BoundView, delta: DataFrame, a: int, b: int) -> DataFrame:
    """Rows in which a delta is wrong by commit (C10): against the join of the complete logs, which no propagation method takes part in."""
    named = {name: f"history_{view.spec.name}_{name}" for _, name in view.spec.positions}
    for i, (_, name) in enumerate(view.spec.positions):
        view.logs[i].df.createOrReplaceTempView(named[name])
    truth = view.spark.sql(delta_sql(history_join_sql(view.spec, lambda r: f"SELECT * FROM {named[r]}"), a, b)).withColumnsRenamed({"cnt": W, "seq": SEQ})
    return mismatches(delta.where((F.col(SEQ) > a) & (F.col(SEQ) <= b)), truth)


WORKLOADS = {f"W{i}": f for i, f in enumerate((late_decision, daily_results, delete_meets_delete, insert_meets_insert, plane, three_uniform_steps, two_widths, star, growth, busy_updates, suspended, late_commits, every_interval, many_views), 1)}


def run_workload(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return WORKLOADS[name](spark, sf_dir)
