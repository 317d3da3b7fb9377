"""Every propagation method against the history join, on small random and hand-made histories."""

import random

import pytest

from tideview.operators.algebra import SEQ, W, bag_equal, net_effect
from tideview.plans.clock import CommitClock, ScriptedClock
from tideview.plans.correct import Sink, delta_corrected
from tideview.plans.pacing import CascadeView, FixedPolicy, StaggeredPacer, UniformPacer
from tideview.plans.spec import BoundView, ViewSpec
from tideview.plans.sync import delta_subset_expansion, delta_telescoped, query_counts
from tideview.plans.term import Term, Window, is_realizable, is_synchronous, merge_terms, whole
from tideview.sources.changelog import ChangeLog

NAMES = ["r1", "r2", "r3", "r4"]


class TinyLog(ChangeLog):
    """A log from a list, whose manifest needs no query."""

    def __init__(self, spark, name, rows):
        super().__init__(spark.createDataFrame(rows or [("none", 0, 0)], f"k string, {W} long, {SEQ} long").where(f"{W} <> 0"), name)
        self.rows = rows
        self._extents = {}
        for _, _, s in rows:
            n, lo, hi = self._extents.get(s // self.bucket_width, (0, s, s))
            self._extents[s // self.bucket_width] = (n + 1, min(lo, s), max(hi, s))

    def is_empty(self, a, b):
        return not any(a < s <= b for _, _, s in self.rows)


def view_of(spark, histories, net_relations=False):
    n = len(histories)
    spec = ViewSpec("tiny", tuple((f"a{i}", NAMES[i]) for i in range(n)), {"k": "a0.k"}, tuple(f"a{i}.k = a{i + 1}.k" for i in range(n - 1)))
    return BoundView(spec, {NAMES[i]: TinyLog(spark, NAMES[i], h) for i, h in enumerate(histories)}, net_relations)


def truth(histories, a, b):
    """Net delta by commit: the history join, in plain Python."""
    out = {}

    def go(i, k, w, s):
        if i == len(histories):
            if a < s <= b:
                out[(k, s)] = out.get((k, s), 0) + w
            return
        for kk, ww, ss in histories[i]:
            if k in (None, kk):
                go(i + 1, kk, w * ww, max(s, ss))

    go(0, None, 1, 0)
    return {x: w for x, w in out.items() if w}


def net(df, a, b):
    rows = net_effect(df, keep_seq=True).where(f"{SEQ} > {a} AND {SEQ} <= {b}").collect()
    return {(r["k"], r[SEQ]): r[W] for r in rows}


def history(rng, last, size):
    rows, live = [], {}
    for s in sorted(rng.randrange(0, last + 1) for _ in range(size)):
        k = rng.choice("xy")
        if live.get(k, 0) > 0 and rng.random() < 0.4:
            rows.append((k, -1, s))
            live[k] -= 1
        else:
            rows.append((k, 1, s))
            live[k] = live.get(k, 0) + 1
    return rows


def test_delete_meets_delete(spark):
    h = [[("x", 1, 0), ("x", -1, 3)], [("x", 1, 0), ("x", -1, 6)]]
    v = view_of(spark, h, net_relations=True)
    sink = Sink(v, CommitClock(9))
    delta_corrected(sink, whole(2), (0, 0), 8, skip_empty=False)
    raw = [f.collect() for f in sink.frames()]
    assert sorted(len(r) for r in raw) == [0, 0, 0, 1]
    assert [(r[W], r[SEQ]) for f in raw for r in f] == [(-1, 3)]
    assert net(sink.rows(), 0, 8) == {("x", 3): -1}


def test_insert_meets_insert(spark):
    v = view_of(spark, [[("x", 1, 3)], [("x", 1, 6)]])
    sink = Sink(v, CommitClock(9))
    delta_corrected(sink, whole(2), (0, 0), 8)
    assert sorted((r[W], r[SEQ]) for f in sink.frames() for r in f.collect()) == [(-1, 3), (1, 3), (1, 6)]
    assert net(sink.rows(), 0, 8) == {("x", 6): 1}


@pytest.mark.parametrize("histories,want", [([[("x", 2, 0), ("x", -1, 4)], [("x", 1, 0), ("x", 1, 2)]], {("x", 2): 2, ("x", 4): -2}), ([[("x", 1, 0), ("x", -1, 5), ("x", 1, 5)], [("x", 1, 0)]], {}), ([[("x", 1, 5)], [("x", 1, 5)]], {("x", 5): 1})])
def test_bags_updates_without_change_and_ties(spark, histories, want):
    v = view_of(spark, histories)
    assert net(delta_subset_expansion(v, 0, 9), 0, 9) == want
    sink = Sink(v, CommitClock(12))
    delta_corrected(sink, whole(2), (0, 0), 9)
    assert net(sink.rows(), 0, 9) == want


@pytest.mark.parametrize("n,seed", [(1, 0), (2, 1), (2, 2), (3, 3), (3, 4)])
def test_all_methods_agree_with_the_history_join(spark, n, seed):
    rng = random.Random(seed)
    h = [history(rng, 20, 6) for _ in range(n)]
    v, want = view_of(spark, h), truth(h, 3, 14)
    assert net(delta_subset_expansion(v, 3, 14), 3, 14) == want
    assert net(delta_telescoped(v, 3, 14, timed=True), 3, 14) == want
    assert bag_equal(delta_telescoped(v, 3, 14), delta_subset_expansion(v, 3, 14))
    sink = Sink(v, ScriptedClock(14, (rng.randrange(3) for _ in range(200)), 20))
    delta_corrected(sink, whole(n), (3,) * n, 14)
    assert net(sink.rows(), 3, 14) == want
    # one pass for all queries gives the rows of the queries one by one
    assert bag_equal(sink.rows(), sink.rows(together=False), keep_seq=True) and net(sink.rows(together=False), 3, 14) == want
    uniform = UniformPacer(Sink(v, ScriptedClock(12, (rng.randrange(3) for _ in range(200)), 20)), 0, FixedPolicy(6))
    uniform.run_until(12)
    assert uniform.hwm >= 12 and net(uniform.sink.rows(), 0, uniform.hwm) == truth(h, 0, uniform.hwm)


@pytest.mark.parametrize("n,ownership,seed", [(2, "deferred2", 5), (2, "deferred2", 6), (2, "vector", 7), (2, "boxes", 8), (3, "vector", 9), (3, "boxes", 10)])
def test_staggered_is_complete_up_to_its_mark(spark, n, ownership, seed):
    rng = random.Random(seed)
    h = [history(rng, 16, 5) for _ in range(n)]
    v = view_of(spark, h)
    clock = ScriptedClock(3, (rng.randrange(2) for _ in range(400)), 16)
    pacer = StaggeredPacer(Sink(v, clock), 0, [FixedPolicy(rng.randrange(2, 7)) for _ in range(n)], ownership)
    for _ in range(14):
        if not pacer.step():
            clock.now = min(16, clock.now + 2)
    assert pacer.hwm > 0
    assert net(pacer.sink.rows(), 0, pacer.hwm) == truth(h, 0, pacer.hwm)


class Scripted:
    def __init__(self, ends):
        self.ends = list(ends)

    def next(self, log, t, closed, ledger=None):
        return self.ends.pop(0)


class At(CommitClock):
    """Forward queries run at given commits; corrections at the commit of the query that they correct."""

    def __init__(self, runs):
        super().__init__(200)
        self.runs = list(runs)
        self.now_at = 0

    def pin(self):
        return self.now_at

    def closed(self):
        return 200


@pytest.mark.parametrize("ownership,right", [("printed", False), ("vector", True), ("boxes", True)])
def test_three_positions_need_another_rule(spark, ownership, right):
    h = [[("x", 1, 1)], [("x", 1, 5)], [("x", 1, 15)]]
    v = view_of(spark, h)
    for log in v.logs:
        log.is_empty = lambda a, b: a >= b
    ends = [Scripted([2, 8, 16]), Scripted([6, 16]), Scripted([2, 16])]
    runs = [10, 20, 40, 60, 80, 120, 160]
    clock = At(runs)
    pacer = StaggeredPacer(Sink(v, clock), 0, ends, ownership, allow_inexact=True)
    for ran in runs:
        clock.now_at = ran
        pacer.step()
    got = net(pacer.sink.rows(), 0, 15)
    assert (got == {("x", 15): 1}) is right
    if not right:
        assert got == {("x", 1): -1, ("x", 15): 1}
        with pytest.raises(ValueError):
            StaggeredPacer(Sink(v, clock), 0, ends, "deferred2")


def test_least_commit_is_needed(spark):
    v = view_of(spark, [[("x", 1, 0), ("x", -1, 3)], [("x", 1, 0), ("x", -1, 6)]])
    assert net(delta_subset_expansion(v, 0, 8), 0, 8) == {("x", 3): -1}
    assert net(delta_subset_expansion(v, 0, 8, rule="max"), 0, 8) != {("x", 3): -1}


def test_cascade(spark):
    rng = random.Random(11)
    h = [history(rng, 14, 5) for _ in range(3)]
    logs = {NAMES[i]: TinyLog(spark, NAMES[i], x) for i, x in enumerate(h)}
    levels = [ViewSpec("l1", (("a", "r1"), ("b", "r2")), {"k": "a.k"}, ("a.k = b.k",)), ViewSpec("l2", (("a", "l1"), ("b", "r3")), {"k": "a.k"}, ("a.k = b.k",))]
    out = CascadeView(levels, logs, lambda v: Sink(v, CommitClock(14)), [FixedPolicy(5), FixedPolicy(9)]).run_until(12)
    assert net(out.df, 0, 12) == truth(h, 0, 12)


def test_realizability():
    q = Term((Window(0, 5), None, None))
    assert is_realizable(q, (None, 5, 5), 5) and not is_realizable(q, (None, 5, 5), 6) and not is_realizable(q, (None, 3, 5), 5)
    assert is_synchronous(q, (None, 5, 5), 5) and not is_synchronous(Term((Window(0, 5),) * 3), (None,) * 3, 5)
    assert is_realizable(Term((Window(0, 5),) * 2), (None, None), 70)


def test_query_counts(spark):
    assert [query_counts(n)["compensated"] for n in (1, 2, 3, 4)] == [1, 4, 15, 64]
    assert [query_counts(n)["pinned"] for n in (1, 2, 3, 4)] == [1, 4, 12, 32]
    for n in (1, 2, 3):
        v = view_of(spark, [[("x", 1, 3)]] * n)
        sink = Sink(v, ScriptedClock(10, iter(range(10, 999)), 10**6))
        delta_corrected(sink, whole(n), (0,) * n, 8, skip_empty=False)
        assert sink.ledger.n_queries() == query_counts(n)["compensated"]
        sink = Sink(v, CommitClock(10))
        delta_corrected(sink, whole(n), (0,) * n, 8, skip_empty=False)
        assert sink.ledger.n_queries() == query_counts(n)["pinned"]
        sink = Sink(v, CommitClock(8))
        delta_corrected(sink, whole(n), (0,) * n, 8, skip_empty=False)
        assert sink.ledger.n_queries() == query_counts(n)["subset"]


def test_refused_views(spark):
    log = TinyLog(spark, "r1", [("x", 1, 0)])
    for bad in (dict(select={"k": "a.k"}, where="a.__w > 0"), dict(select={"k": "a.nothing"}), dict(select={"__k": "a.k"}), dict(select={"k": "a.k + rand()"})):
        with pytest.raises(ValueError):
            BoundView(ViewSpec("bad", (("a", "r1"),), **bad), {"r1": log})


def test_merging_terms():
    t = lambda a, b, sign=1: Term((Window(a, b), Window(0, 9)), sign)
    assert merge_terms([t(0, 3), t(5, 7), t(3, 5)]) == [t(0, 7)]
    assert merge_terms([t(0, 3), t(0, 3, -1), t(4, 5)]) == [t(4, 5)]
    assert merge_terms([t(0, 3), t(3, 5, -1)]) == [t(0, 3), t(3, 5, -1)]


def test_netting_first_changes_nothing(spark):
    h = [[("x", 1, 0), ("x", 1, 4), ("x", -1, 4)], [("x", 1, 2), ("x", -1, 5)]]
    plain = view_of(spark, h)
    netted = BoundView(plain.spec, {NAMES[i]: log for i, log in enumerate(plain.logs)}, net_relations=True, net_changes=True)
    assert net(delta_subset_expansion(plain, 0, 9), 0, 9) == net(delta_subset_expansion(netted, 0, 9), 0, 9) == truth(h, 0, 9)


def test_event_views_reach_the_end_of_the_log(spark):
    """Commits of events are their numbers and go on beyond any fixed interval."""
    import duckdb

    from tideview import queries

    sf = "/root/testdata/sf0.01"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{sf}/events.parquet'")
    for name, where in (("corrected_v1", "event_type = 'purchase'"), ("selfjoin_v6", None)):
        got = queries.QUERIES[name](spark, sf)
        want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({queries.SQL[name]})").fetchall()
        assert sorted(map(tuple, got.collect())) == sorted(want) and max(r[got.columns.index("seq")] for r in want) > 5000
        if where:
            assert len(want) == con.execute(f"SELECT count(*) FROM events WHERE {where}").fetchone()[0]


def test_queries_of_changes_alone_are_merged(spark):
    """In one pass, adjacent windows of queries without relations are one query; the rows are the same."""
    h = [[("x", 1, 0), ("x", 1, 4), ("x", -1, 6)], [("x", 1, 2), ("x", -1, 5)]]
    sink = Sink(view_of(spark, h), CommitClock(9))
    for lo, hi in ((0, 3), (3, 5), (5, 9)):
        sink.run(Term((Window(lo, hi), Window(0, 9)), -1), 9)
    sink.run(whole(2).with_window(0, 0, 9), 9)
    assert bag_equal(sink.rows(), sink.rows(together=False), keep_seq=True)


@pytest.mark.parametrize("large", [1 << 40, 0])
def test_changed_combinations_meet_large_relations_counted(spark, monkeypatch, large):
    """Literals that look like columns, conditions of one position and of none, relations without a link, and changes that are written and counted."""
    from tideview.plans import fuse

    monkeypatch.setattr(fuse, "LARGE_BYTES", large)
    rng = random.Random(41)
    h = [history(rng, 14, 6) for _ in range(3)]
    logs = {NAMES[i]: TinyLog(spark, NAMES[i], x) for i, x in enumerate(h)}
    spec = ViewSpec("odd", (("a", "r1"), ("b", "r2"), ("c", "r3")), {"k": "a.k", "m": "concat(c.k, 'a.k')"}, ("a.k = b.k", "c.k <> 'b.k'", "c.k <> 'y'", "1 = 1"))
    sink = Sink(BoundView(spec, logs), ScriptedClock(9, iter([1] * 99), 14))
    delta_corrected(sink, whole(3), (2,) * 3, 9)
    assert bag_equal(sink.rows(), sink.rows(together=False), keep_seq=True)
    got = {(r["k"], r["m"], r[SEQ]): r[W] for r in net_effect(sink.rows(), keep_seq=True).where(f"{SEQ} > 2 AND {SEQ} <= 9").collect()}
    want = {}
    for k1, w1, s1 in h[0]:
        for k2, w2, s2 in h[1]:
            for k3, w3, s3 in h[2]:
                if k1 == k2 and k3 != "y" and 2 < max(s1, s2, s3) <= 9:
                    at = (k1, k3 + "a.k", max(s1, s2, s3))
                    want[at] = want.get(at, 0) + w1 * w2 * w3
    assert got == {x: w for x, w in want.items() if w}


def test_results_of_a_theta_view_are_netted_where_they_arise(spark, monkeypatch):
    """A theta view has many times the rows of its relations: they are made in as many tasks as they ask for and no shuffle has them; relations
    are netted first, as most of their changes are of columns that the view does not show."""
    import contextlib
    import io
    import re

    import duckdb

    from tideview import queries
    from tideview.plans import fuse

    monkeypatch.setattr(fuse, "TASK_ROWS", 500, raising=False)
    sf = "/root/testdata/sf0.01"
    got = queries.QUERIES["theta_v10"](spark, sf)
    with contextlib.redirect_stdout(io.StringIO()) as plan:
        got.explain()
    shuffles = re.findall(r"Exchange hashpartitioning\((.*?)\)", plan.getvalue())
    assert shuffles and not any("s_suppkey" in x and "c_custkey" in x for x in shuffles)
    assert got.rdd.getNumPartitions() > 4
    con = duckdb.connect()
    for t in ("customer", "supplier"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({queries.SQL['theta_v10']})").fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want)


@pytest.mark.parametrize("n,shown,small", [(2, "a0.k", 32 << 20), (2, "a1.k", 0), (2, "upper(a0.k)", 32 << 20), (3, "a2.k", 32 << 20), (3, "a0.k", 0)])
def test_views_that_fan_out(spark, monkeypatch, n, shown, small):
    """Spread over tasks or not, broadcast or not, with and without a column to spread by: the same delta."""
    from tideview.plans import fuse

    monkeypatch.setattr(fuse, "TASK_ROWS", 5)
    rng = random.Random(n)
    h = [history(rng, 14, 9) for _ in range(n)]
    plain = view_of(spark, h)
    spec = ViewSpec("wide", plain.spec.positions, {"k": shown}, plain.spec.on)
    view = BoundView(spec, {NAMES[i]: log for i, log in enumerate(plain.logs)}, net_relations=True, net_changes=True, broadcast_bytes=small, fans_out=True)
    sink = Sink(view, ScriptedClock(9, iter([1] * 99), 14))
    delta_corrected(sink, whole(n), (2,) * n, 9)
    got = net(sink.rows(), 2, 9)
    assert {(k.lower(), s): w for (k, s), w in got.items()} == truth(h, 2, 9)
    assert fuse.most_combinations(view, 2, [14] * n) >= fuse.changed_combinations(view, 2, [14] * n).count()
