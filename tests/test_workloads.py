"""The workloads, and what they are to show."""

import pytest

from tideview.workloads import run_workload

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name,rows", [("W3", [("x", -1, 3)]), ("W4", [("x", 1, 6)])])
def test_least_commits(spark, name, rows):
    assert [(r["k"], r["cnt"], r["seq"]) for r in run_workload(name, spark, SF).collect()] == rows


@pytest.mark.parametrize("name", ["W10", "W12", "W13"])
def test_nothing_differs(spark, name):
    assert run_workload(name, spark, SF).isEmpty()


def test_one_delta_is_four_rectangles(spark):
    rows = run_workload("W5", spark, SF).collect()
    assert sorted(r["shape"] for r in rows) == ["DD", "DD", "DR", "RD"] and sorted(r["sign"] for r in rows) == [-1, -1, 1, 1]
    assert all(r["t_exec"] >= r["t_new"] and r["rows_out"] is not None and r["wrong"] == 0 for r in rows)


def test_three_steps_are_twelve_queries(spark):
    rows = run_workload("W6", spark, SF).collect()
    assert len({r["step"] for r in rows}) == 3 and len(rows) <= 12 and {r["t_new"] for r in rows if r["kind"] == "forward"} == {500, 600, 700}
    assert {r["wrong"] for r in rows} == {0} and sum(r["rows_out"] for r in rows) > 0


def test_mark_follows_the_oldest_open_query(spark):
    rows = run_workload("W7", spark, SF).orderBy("step").collect()
    marks = [r["hwm"] for r in rows]
    assert marks == sorted(marks) and marks[-1] >= 700 and {r["hi"] - r["lo"] for r in rows if r["position"] == 0} >= {50}
    assert {r["wrong"] for r in rows} == {0}


def test_star_needs_fewer_queries(spark):
    rows = {r["method"]: r for r in run_workload("W8", spark, SF).collect()}
    assert rows["staggered"]["n_queries"] < rows["uniform"]["n_queries"] and rows["staggered"]["correction_share"] < rows["uniform"]["correction_share"]
    assert all(r["wrong"] == 0 and r["rows_out"] > 0 for r in rows.values())


def test_suspended_processes_wait_for_each_other(spark):
    assert [tuple(r) for r in run_workload("W11", spark, SF).collect()] == [(460, 460, 0), (490, 460, 0), (490, 490, 0)]


def test_many_views(spark):
    rows = run_workload("W14", spark, SF).collect()
    assert len(rows) == 4 and all(r["wrong"] == 0 for r in rows)


def test_counts(spark):
    assert [tuple(r) for r in run_workload("W9", spark, SF).orderBy("n").collect()] == [(1, 1, 1, 1, 1), (2, 3, 2, 4, 4), (3, 7, 3, 15, 12), (4, 15, 4, 64, 32)]
