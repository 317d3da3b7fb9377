"""Storage, apply, capture, streams, and the operators around the methods."""

import datetime as dt
import threading
import time

import pytest
from pyspark.sql import functions as F

from tests.test_propagation import net, truth, view_of
from tideview.functions import sql as fsql
from tideview.operators import capture, ops
from tideview.operators.algebra import SEQ, W, bag_equal, bag_except, bag_intersect, bag_union, expand_copies, net_effect
from tideview.operators.baselines import compare_methods, compare_pacers, full_refresh
from tideview.operators.summary import AggView, minmax_merge
from tideview.operators.viewdelta import AggApplier, MinMaxApplier, UnionDelta, ViewApplier, ViewDelta
from tideview.plans.clock import CommitClock, CommitLog, MarkerTable
from tideview.plans.ledger import cancellation_ratio
from tideview.plans.pacing import FixedPolicy, RatePolicy, RowBudgetPolicy, StaggeredPacer, TimePolicy, UniformPacer
from tideview.plans.spec import BoundView, ViewSpec
from tideview.plans.views import V2
from tideview.sources import datasource
from tideview.sources.changelog import ChangeLog, StoredLog
from tideview.sources.control import ControlStore
from tideview.sources.fixtures import Catalog
from tideview.streaming import capture as stream

SF = "/root/testdata/sf0.001"


def bag(spark, rows):
    return spark.createDataFrame(rows, f"k string, {W} long, {SEQ} long")


def test_stored_log(spark, tmp_path):
    log = ChangeLog(bag(spark, [("a", 1, 0), ("b", 2, 3), ("a", -1, 70), ("c", 1, 130), ("b", -1, 131)]))
    stored = StoredLog.create(spark, str(tmp_path / "log"), log)
    for a, b in ((-1, 200), (0, 70), (70, 130), (131, 200)):
        assert bag_equal(stored.window(a, b), log.window(a, b), keep_seq=True)
        assert stored.is_empty(a, b) == log.window(a, b).isEmpty()
    stored.checkpoint(100)
    assert bag_equal(stored.as_of(130), log.as_of(130)) and bag_equal(stored.as_of(50), log.as_of(50))
    plan = stored.window(70, 130)._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull" in plan and "PushedFilters" in plan
    stored.vacuum(100)
    assert bag_equal(stored.as_of(130), log.as_of(130))
    with pytest.raises(ValueError):
        stored.vacuum(120)
    assert stored.closed_seq() == 131
    # another process that opens the folder knows the checkpoint and what is gone
    again = StoredLog(spark, str(tmp_path / "log"), "again")
    assert bag_equal(again.as_of(130), log.as_of(130)) and again.checkpoints == [100] and again.vacuumed == 100
    assert bag_equal(again.window(100, 131), log.window(100, 131), keep_seq=True) and again.columns == ["k"]
    for refused in (lambda: again.window(60, 131), lambda: again.as_of(99)):
        with pytest.raises(ValueError):
            refused()
    again.compact()
    assert bag_equal(again.window(100, 131), log.window(100, 131), keep_seq=True) and bag_equal(again.as_of(131), log.as_of(131))


def test_appends(spark, tmp_path):
    """A named append counts once; files of one that did not reach the manifest are not seen; one of two writers fails."""
    stored = StoredLog(spark, str(tmp_path / "log"), "k")
    assert stored.append(bag(spark, [("a", 1, 0)]), "one") and not stored.append(bag(spark, [("a", 1, 0)]), "one")
    bag(spark, [("lost", 1, 1)]).withColumn("__bucket", F.lit(0)).write.partitionBy("__bucket").parquet(str(tmp_path / "log/changes/part=failed"))
    assert [r["k"] for r in StoredLog(spark, str(tmp_path / "log"), "k").df.collect()] == ["a"]
    other = StoredLog(spark, str(tmp_path / "log"), "k")
    stored.append(bag(spark, [("b", 1, 1)]))
    with pytest.raises(RuntimeError):
        other.append(bag(spark, [("c", 1, 1)]))
    other.refresh()
    other.append(bag(spark, [("c", 1, 65)]), closed=64)
    assert sorted(r["k"] for r in other.df.collect()) == ["a", "b", "c"] and other.closed_seq() == 64
    assert other.extents() == {-1: (1, 0, 0), 0: (1, 1, 1), 1: (1, 65, 65)} and other.rows_in(0, 100) == 2


def test_data_source(spark, tmp_path):
    StoredLog.create(spark, str(tmp_path / "log"), ChangeLog(bag(spark, [("a", 1, 0), ("b", 2, 3), ("a", -1, 70), ("c", 1, 130)])))
    datasource.register(spark)
    df = spark.read.format("changelog").schema(f"k string, {W} long, {SEQ} long").options(path=str(tmp_path / "log"), lo=0, hi=100).load()
    assert sorted(map(tuple, df.collect())) == [("a", -1, 70), ("b", 2, 3)]


def test_apply_and_rewind(spark, tmp_path):
    h = [[("x", 1, 0), ("y", 1, 2), ("x", -1, 7)], [("x", 2, 0), ("y", 1, 5), ("y", -1, 8)]]
    v, control = view_of(spark, h), ControlStore(spark, str(tmp_path / "control"))
    delta = ViewDelta(v, CommitClock(9), spark, str(tmp_path / "delta"), control)
    view = ViewApplier(spark, delta, str(tmp_path / "view"), control, buckets=3)
    view.materialize(0)
    pacer = UniformPacer(delta, 0, FixedPolicy(4))
    pacer.run_until(8)
    control.set_hwm("tiny", pacer.hwm)

    def want(t):
        return {k: n for k in "xy" if (n := sum(w for (kk, _), w in truth(h, -1, t).items() if kk == k))}

    got = lambda: {r["k"]: r[W] for r in view.read().collect()}
    for t in (0, 3, 5, 6, 7, 8):
        view.advance_to(t)
        assert got() == want(t) and view.mat == t
    for t in (7, 5, 1):
        view.rewind_to(t)
        assert got() == want(t)
    with pytest.raises(ValueError):
        view.advance_to(12)
    control.pause(view.name, "apply")
    view.advance_to(8)
    assert view.mat == 1
    control.resume(view.name, "apply")
    view.advance_to(8)
    assert got() == want(8)
    # a restarted process finds its queries in the manifest and writes none twice
    before = net(delta.rows(), 0, 8)
    again = ViewDelta(v, CommitClock(9), spark, str(tmp_path / "delta"), control)
    UniformPacer(again, 0, FixedPolicy(4)).run_until(8)
    assert net(again.rows(), 0, 8) == before and set(again.terms) == set(delta.terms)
    again.compact()
    assert net(again.rows(), 0, 8) == before and len(again.terms) == 1
    again.vacuum(5)
    assert net(again.rows(), 5, 8) == truth(h, 5, 8)
    assert all(r.rows_out is not None for r in delta.ledger.rows)


def _tiny_delta(spark, tmp_path, now=9, **options):
    h = [[("x", 1, 0), ("y", 1, 2), ("x", -1, 7)], [("x", 2, 0), ("y", 1, 5), ("y", -1, 8)]]
    control = ControlStore(spark, str(tmp_path / "control"))
    return h, control, ViewDelta(view_of(spark, h), CommitClock(now), spark, str(tmp_path / "delta"), control, **options)


@pytest.mark.parametrize("make", [lambda d: UniformPacer(d, 0, FixedPolicy(4)), lambda d: StaggeredPacer(d, 0, [FixedPolicy(4), FixedPolicy(3)])])
def test_propagation_dies_after_every_query(spark, tmp_path, make):
    """and starts again when the clock has moved: nothing is counted twice, nothing is left out."""
    from tideview.queries import interrupted

    life = 0
    while True:
        h, control, delta = _tiny_delta(spark, tmp_path, 9 + 3 * life)
        if not interrupted(delta, 1, lambda d: make(d).run_until(8)):
            break
        life += 1
        delta.compact()  # a compaction between lives leaves the unfinished step alone
    assert life >= 3
    assert net(delta.rows(), 0, 8) == truth(h, 0, 8) and delta.hwm() >= 8


def test_steps_in_one_pass(spark, tmp_path):
    h, control, delta = _tiny_delta(spark, tmp_path, together=True)
    UniformPacer(delta, 0, FixedPolicy(4)).run_until(8)
    assert net(delta.rows(), 0, 8) == truth(h, 0, 8) and len(delta.terms) == 2
    again = _tiny_delta(spark, tmp_path, 30, together=True)[2]
    assert UniformPacer(again, 0, FixedPolicy(4)).hwm == 8 == again.hwm()


def test_marks_refuse(spark, tmp_path):
    h, control, delta = _tiny_delta(spark, tmp_path)
    view = ViewApplier(spark, delta, str(tmp_path / "view"), control, buckets=2, fold_share=100, fold_patches=2)
    view.materialize(0)
    UniformPacer(delta, 0, FixedPolicy(4)).run_until(8)
    state = lambda: {r["k"]: r[W] for r in view.read().collect()}
    view.advance_to(3)
    before = state()
    with pytest.raises(ValueError):
        view.rewind_to(8)  # forward by mistake
    assert view.mat == 3 and state() == before
    with pytest.raises(ValueError):
        delta.vacuum(5)  # the view still needs (3, 5]
    delta.vacuum(2)
    for refused in (lambda: view.rewind_to(0), lambda: delta.window(1, 8)):
        with pytest.raises(ValueError):
            refused()
    assert view.mat == 3 and state() == before
    for t in (5, 6, 7, 8):
        view.advance_to(t)
        assert state() == {k: n for k in "xy" if (n := sum(w for (kk, _), w in truth(h, -1, t).items() if kk == k))}
    costs = view.cost_rows().collect()
    assert [(r["from_seq"], r["to_seq"]) for r in costs] == [(0, 3), (3, 5), (5, 6), (6, 7), (7, 8)] and any(r["rewritten_buckets"] for r in costs)
    control.pause(view.name, "apply")
    view.rewind_to(7)
    assert view.mat == 8
    control.pause(delta.name, "propagate")
    assert not UniformPacer(delta, 0, FixedPolicy(4)).step()


def test_a_wrong_delta_is_not_published(spark, tmp_path):
    h, control, delta = _tiny_delta(spark, tmp_path)
    view = ViewApplier(spark, delta, str(tmp_path / "view"), control, buckets=2)
    view.materialize(0)
    delta.window = lambda a, b: bag(spark, [("x", -9, 1)])
    with pytest.raises(RuntimeError):
        view.advance_to(5, hwm=8)
    assert view.mat == 0 and {r["k"]: r[W] for r in view.read().collect()} == {"x": 2}


def test_union_and_groups_follow(spark, tmp_path):
    h, control, one = _tiny_delta(spark, tmp_path)
    v = view_of(spark, h)
    two = ViewDelta(BoundView(ViewSpec("other", v.spec.positions, v.spec.select, v.spec.on, "a0.k = 'x'"), {n: log for (_, n), log in zip(v.spec.positions, v.logs)}), CommitClock(9), spark, str(tmp_path / "other"), control)
    both = UnionDelta("both", [one, two])
    view, groups = ViewApplier(spark, both, str(tmp_path / "u"), control, buckets=2), AggApplier(spark, AggView(("k",), {"ones": "1"}), both, str(tmp_path / "g"), control, buckets=2)
    view.materialize(0)
    groups.materialize(0)
    UniformPacer(one, 0, FixedPolicy(8)).run_until(8)
    assert both.hwm() == 0
    StaggeredPacer(two, 0, [FixedPolicy(8), FixedPolicy(8)]).run_until(8)
    for t in (0, 5, 7, 8):
        view.advance_to(t)
        groups.advance_to(t)
        want = {k: n for k in "xy" if (n := sum(w * (2 if kk == "x" else 1) for (kk, _), w in truth(h, -1, t).items() if kk == k))}
        assert {r["k"]: r[W] for r in view.read().collect()} == want == {r["k"]: r["n"] for r in groups.read().collect()} == {r["k"]: r["ones"] for r in groups.read().collect()}


def test_extremes_follow_the_view(spark, tmp_path):
    h, control, delta = _tiny_delta(spark, tmp_path)
    view = ViewApplier(spark, delta, str(tmp_path / "view"), control, buckets=2)
    view.materialize(0)
    extremes = MinMaxApplier(view, ["k"], "k", str(tmp_path / "x"))
    extremes.materialize()
    UniformPacer(delta, 0, FixedPolicy(8)).run_until(8)
    for t in (5, 7, 8):
        extremes.advance_to(t)
        assert {tuple(r) for r in extremes.read().collect()} == {(k, k, k) for k in "xy" if sum(w for (kk, _), w in truth(h, -1, t).items() if kk == k)} and extremes.mat == view.mat == t
    with pytest.raises(ValueError):
        extremes.advance_to(5)


def test_measures_of_executed_queries(spark, tmp_path):
    h, control, delta = _tiny_delta(spark, tmp_path)
    UniformPacer(delta, 0, FixedPolicy(8)).run_until(8)
    r = delta.ledger.measures(spark).first()
    raw = delta.rows()
    assert r["n_queries"] == delta.ledger.n_queries() == len(delta.terms) and r["rows_out"] == raw.count() and r["copies"] == raw.agg(F.sum(F.abs(W))).first()[0]
    assert 0 < r["correction_share"] < 1 and 0 <= r["correction_row_share"] <= 1 and r["widest"] >= 8 and r["wall_ms"] > 0
    assert cancellation_ratio(raw, net_effect(raw, keep_seq=True)) >= 1


def test_rows_keep_times(spark, tmp_path):
    t0 = dt.datetime(2024, 1, 1)
    commits = spark.createDataFrame([(s, t0 + dt.timedelta(hours=s)) for s in range(12)], "seq long, commit_ts timestamp")
    h, control, delta = _tiny_delta(spark, tmp_path, commits=commits)
    log = CommitLog(commits)
    UniformPacer(delta, 0, TimePolicy(log, 3 * 3600)).run_until(8)
    assert delta.hwm() == 8 and all(r["__ts"] == t0 + dt.timedelta(hours=r[SEQ]) for r in delta.window(0, 8, times=True).collect())
    delta.compact()
    assert net(delta.rows(), 0, 8) == truth(h, 0, 8) and "__ts" in delta.rows(times=True).columns


def test_control_store_refuses_a_second_writer(spark, tmp_path):
    c = ControlStore(spark, str(tmp_path))
    assert c.put("x", {"a": 1}, expect=0) == 1 and c.get("x") == {"a": 1}
    with pytest.raises(RuntimeError):
        c.put("x", {"a": 2}, expect=0)
    # of writers at the same moment one wins
    wins = []

    def write(n):
        try:
            wins.append(ControlStore(spark, str(tmp_path)).put("race", {"by": n}, expect=0))
        except RuntimeError:
            pass

    threads = [threading.Thread(target=write, args=(n,)) for n in range(8)]
    [t.start() for t in threads]
    [t.join() for t in threads]
    assert wins == [1] and not [x for x in (tmp_path / "race").iterdir() if x.name.endswith(".tmp")]


def test_capture_follows_commit_order(spark):
    changes = spark.createDataFrame([(1, "a", 1, 1), (2, "b", 1, 2), (3, "c", 1, 3)], f"txid long, k string, {W} long, stmt long")
    commits = spark.createDataFrame([(2, 1), (1, 2)], "txid long, seq long")
    got = {r["k"]: r[SEQ] for r in capture.capture_from_log(changes.drop("stmt"), commits).collect()}
    assert got == {"b": 1, "a": 2}
    assert {r["k"]: r[SEQ] for r in capture.capture_inline(changes, "stmt").collect()} == {"a": 1, "b": 2, "c": 3}
    assert [r["txid"] for r in capture.orphans(changes, commits).collect()] == [3]
    assert capture.relevant_commits(changes.where("k = 'a'"), commits).collect() == [(1, 2)]
    same = dt.datetime(2024, 1, 1)
    tx = spark.createDataFrame([(5, same), (4, same), (9, same - dt.timedelta(1))], "txid long, commit_ts timestamp")
    assert {r["txid"]: r["seq"] for r in capture.capture_with_commit_hook(tx).collect()} == {9: 1, 4: 2, 5: 3}
    assert capture.capture_footprint(changes, commits).first()["log_extra"] == pytest.approx(2 / 3)
    old, new = (spark.createDataFrame([(x,) for x in s], "k string") for s in ("aab", "abc"))
    assert {(r["k"], r[W]) for r in capture.capture_from_snapshots(old, new, 4).collect()} == {("a", -1), ("c", 1)}


def test_times_and_markers(spark):
    t = dt.datetime(2024, 1, 1)
    log = CommitLog(spark.createDataFrame([(1, t), (2, t), (3, t + dt.timedelta(hours=1))], "seq long, commit_ts timestamp"))
    assert log.seq_at(t) == 2 and log.seq_at(t + dt.timedelta(minutes=5)) == 2 and log.ts_of(3) == t + dt.timedelta(hours=1)
    assert log.seq_within(0, 60, 3) == 2 and log.seq_within(0, 7200, 3) == 3 and log.seq_within(0, 7200, 1) == 1


def test_a_marker_is_found_when_capture_has_it(spark, tmp_path):
    marks, ran = MarkerTable(spark, str(tmp_path / "m"), StoredLog(spark, str(tmp_path / "log"), "markers")), []
    with pytest.raises(TimeoutError):
        marks.execute(7, "q1", lambda: ran.append(1), timeout=0.2)
    assert ran == [1] and marks.seq_of("q1") is None
    commits = spark.createDataFrame([(7, 42), (8, 43)], "txid long, seq long")

    def capture_later():
        other = MarkerTable(spark, str(tmp_path / "m"), StoredLog(spark, str(tmp_path / "log"), "markers"))
        time.sleep(1)
        for _ in range(2):  # a second turn captures nothing twice
            other.capture(commits)

    late = threading.Thread(target=capture_later)
    late.start()
    assert marks.await_seq("q1") == 42
    late.join()
    marks.write(8, "q2")
    marks.capture(commits)
    assert marks.seq_of("q2") == 43 and marks.captured.df.count() == 2


def test_bags(spark):
    x, y = bag(spark, [("a", 2, 0), ("b", 1, 0)]), bag(spark, [("a", 1, 0), ("c", 1, 0)])
    show = lambda df: {r["k"]: r[W] for r in df.collect()}
    assert show(bag_union(x, y)) == {"a": 3, "b": 1, "c": 1} and show(bag_except(x, y)) == {"a": 1, "b": 1} and show(bag_intersect(x, y)) == {"a": 1}
    assert expand_copies(net_effect(x)).count() == 3


def test_aggregates(spark):
    view = spark.createDataFrame([("g", 5, 1), ("g", 9, 1), ("h", 1, 1)], f"g string, v long, {W} long").withColumn(SEQ, F.lit(0).cast("long"))
    delta = spark.createDataFrame([("g", 9, -1), ("h", 1, -1), ("i", 4, 2)], f"g string, v long, {W} long").withColumn(SEQ, F.lit(1).cast("long"))
    a = AggView(("g",), {"v": "v"})
    got = a.merge(a.summary_delta(view), a.summary_delta(delta))
    assert {tuple(r) for r in got.collect()} == {("g", 1, 5), ("i", 2, 8)}
    assert {r["g"]: r["avg_v"] for r in a.averages(got).collect()} == {"g": 5.0, "i": 4.0}
    old = view.groupBy("g").agg(F.min("v").alias("low"), F.max("v").alias("high"))
    after = net_effect(view.unionByName(delta))
    assert {tuple(r) for r in minmax_merge(old, ["g"], "v", delta, after).collect()} == {("g", 5, 5), ("i", 4, 4)}


def test_policies_and_ledger(spark):
    log = ChangeLog(bag(spark, [(str(i), 1, i) for i in range(1, 101)]))
    assert RowBudgetPolicy(10).next(log, 0, 100) == 10 and RowBudgetPolicy(10).next(log, 95, 100) == 100
    assert RatePolicy(10.0, 8).next(log, 0, 100) == 8
    v = BoundView(V2, Catalog(spark, SF))
    summary = {r["method"]: r["n_queries"] for r in compare_methods(v, 400, 460).summary(spark).collect()}
    assert summary == {"subset": 3, "telescoped": 2, "compensated": 4, "pinned": 4}
    ledger, pacers = compare_pacers(v, 1000, 50, [200, 50], start=400)
    assert pacers["uniform"].hwm >= 1000 and pacers["staggered"].hwm >= 1000
    assert {r["method"] for r in ledger.by_kind(spark).collect()} == {"uniform", "staggered"}
    raw = bag(spark, [("a", 1, 1), ("a", -1, 1), ("b", 1, 1)])
    assert cancellation_ratio(raw, net_effect(raw)) == 3.0


def test_forward_starts_from_the_change(spark):
    v = BoundView(V2, Catalog(spark, SF))
    from tideview.plans.term import whole

    q = whole(2).with_window(1, 400, 402)
    plan = q.to_df(v, 2200)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("o_orderkey") < plan.rindex("c_custkey")
    physical = q.to_df(v, 2200)._jdf.queryExecution().sparkPlan().toString()
    assert "BroadcastHashJoin" in physical and "SortMergeJoin" not in physical
    v.broadcast_bytes = 0
    assert "ResolvedHint" not in q.to_df(v, 2200)._jdf.queryExecution().optimizedPlan().toString()
    assert "c_balance" not in plan and full_refresh(v, 400).columns[0] == "c_custkey"


def test_functions(spark):
    fsql.register_sql(spark)
    assert [tuple(r) for r in spark.sql("SELECT * FROM commit_grid(0, 10, 4)").collect()] == [(0, 4), (4, 8), (8, 10)]
    assert spark.sql("SELECT count(*) FROM expand_weight('x', 3)").first()[0] == 3
    df = spark.createDataFrame([(1.0, 1), (5.0, 2), (9.0, 1), (7.0, 1), (7.0, -1)], "v double, w long")
    assert df.agg(fsql.signed_median("v", "w").alias("m")).first()["m"] == 5.0
    assert df.select(fsql.payload_fingerprint(F.to_json(F.struct("v")))).distinct().count() == 4
    start, delta = bag(spark, [("a", 1, 0)]), bag(spark, [("a", -1, 3), ("b", 1, 5)])
    name = fsql.register_view(spark, "t", start, delta)(4)
    assert spark.table(name).count() == 0 and spark.table("view_delta_t").count() == 2


def test_operators_around(spark):
    e = spark.createDataFrame([(1, 10, "u"), (2, 20, "u"), (3, 30, "w")], "id long, at long, u string")
    r = spark.createDataFrame([("u", 5, "p"), ("u", 15, "q")], "u string, at long, v string")
    assert {x["id"]: x["v"] for x in ops.asof(e, r, "u", "at", "v").collect()} == {1: "p", 2: "q", 3: None}
    t = dt.datetime(2024, 1, 1)
    left = spark.createDataFrame([("u", t)], "u string, a timestamp")
    right = spark.createDataFrame([("u", t + dt.timedelta(seconds=s)) for s in (0, 1, 3600, 3601)], "u string, b timestamp")
    assert ops.within(left, right, "u", "a", "b", 3600).count() == 2
    assert spark.createDataFrame([([1.0, 2.0], [3.0, 4.0])], "a array<float>, b array<float>").select(ops.dot("a", "b")).first()[0] == 11.0
    assert ops.top_of_each(e, "u", "at", 1).count() == 2
    assert spark.range(1).select(ops.day_of(F.lit(35)).alias("d")).select(ops.commit_of(F.col("d"))).first()[0] == 35


def test_stream_equals_batch(spark, tmp_path):
    rows = [(i % 5, i, dt.datetime(2024, 1, 1, 0, i), f"k{i % 3}", 1) for i in range(20)]
    schema = f"txid long, op_no long, change_ts timestamp, k string, {W} long"
    commits = [(t, 10 + t, dt.datetime(2024, 1, 1, 0, 30)) for t in range(5)]
    spark.createDataFrame(rows + rows[:4], schema).repartition(3).write.parquet(str(tmp_path / "changes"))
    spark.createDataFrame(commits, "txid long, seq long, commit_ts timestamp").write.parquet(str(tmp_path / "commits"))
    c = stream.load_stream(spark, str(tmp_path / "changes"), schema)
    m = stream.load_stream(spark, str(tmp_path / "commits"), "txid long, seq long, commit_ts timestamp")
    log, steps, late = StoredLog(spark, str(tmp_path / "log"), "k"), [], []
    q = stream.append_and_pace(stream.close_commits(c, m, "1 hour"), log, steps.append, str(tmp_path / "ck"), lambda df: late.append(df.count()))
    q.awaitTermination()
    assert q.exception() is None
    want = spark.createDataFrame([(k, w, 10 + t) for t, _, _, k, w in rows], f"k string, {W} long, {SEQ} long")
    assert bag_equal(log.window(-1, 100), want, keep_seq=True) and steps and sum(late) == 0


def test_commits_that_are_split_or_late(spark, tmp_path):
    """Changes of a commit may come in several batches while it is open; what comes for a closed one goes to late. A batch that runs again changes nothing."""
    schema = f"k string, {W} long, {SEQ} long"
    batches = [[("a", 1, 1), ("b", 1, 3)], [("c", 1, 3), ("d", 1, 2), ("e", 1, 6)], [("late", 1, 2), ("f", 1, 7)]]
    log, steps, late = StoredLog(spark, str(tmp_path / "log"), "k"), [], []
    for i, rows in enumerate(batches):
        bag(spark, rows).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        q = stream.append_and_pace(stream.load_stream(spark, str(tmp_path / "in"), schema), log, steps.append, str(tmp_path / "ck"), lambda df: late.extend(r["k"] for r in df.collect()), open_commits=2)
        q.awaitTermination()
        assert q.exception() is None
    assert steps == [1, 4, 5] and late == ["late"]
    assert sorted(r["k"] for r in log.df.collect()) == list("abcdef")
    known = dict(log.manifest["parts"])
    assert all(name.startswith("batch-") for name in known) and not log.append(bag(spark, [("again", 1, 9)]), next(iter(known)))


def test_commit_rate_stream(spark, tmp_path):
    t = dt.datetime(2024, 1, 1)
    spark.createDataFrame([(t + dt.timedelta(minutes=m),) for m in (0, 10, 70, 300)], "ts timestamp").write.parquet(str(tmp_path / "in"))
    out = stream.commit_rate_stream(stream.load_stream(spark, str(tmp_path / "in"), "ts timestamp"), "ts", "1 hour", None, "1 hour")
    q = out.writeStream.format("memory").queryName("rates").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((r["begin_ts"].hour, r["n"]) for r in spark.table("rates").collect()) == [(0, 2), (1, 1)]


def test_sinks(spark, tmp_path):
    for k in range(3):
        ops.swap_version(spark.range(k + 1), str(tmp_path / "v"))
    assert ops.read_current(spark, str(tmp_path / "v")).count() == 3
    ops.append_bucketed(bag(spark, [("a", 1, 0), ("b", 1, 65)]), str(tmp_path / "b"))
    assert sorted(r["__bucket"] for r in spark.read.parquet(str(tmp_path / "b")).collect()) == [-1, 1]


def test_no_private_folder_on_a_cluster(spark, monkeypatch):
    from tideview import shared

    class Context:
        master = "spark://somewhere:7077"
        getCheckpointDir = staticmethod(lambda: None)

    class Session:
        sparkContext = Context

        class conf:
            get = staticmethod(lambda *a: None)

    with pytest.raises(ValueError):
        shared.shared_folder(Session)


def test_running_multiplicity(spark, tmp_path):
    schema = f"k string, {W} long"
    spark.createDataFrame([("a", 1), ("a", 1), ("b", -1)], schema).write.parquet(str(tmp_path / "in"))
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        out = stream.running_multiplicity(stream.load_stream(spark, str(tmp_path / "in"), schema), "k")
        q = out.writeStream.format("memory").queryName("copies").outputMode("update").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
        q.awaitTermination()
        assert {tuple(r) for r in spark.table("copies").collect()} == {("a", 2, True), ("b", -1, False)}
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
