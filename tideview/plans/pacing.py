"""Continuous propagation: interval policies, one interval for all relations, or one for each."""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import combinations, product

from .correct import Sink, delta_corrected
from .term import Term, Window, whole


class FixedPolicy:
    def __init__(self, width: int):
        self.width = width

    def next(self, log, t: int, closed: int, ledger=None) -> int:  # noqa: ANN001
        return min(closed, t + self.width)


class PerCommitPolicy(FixedPolicy):
    def __init__(self):
        super().__init__(1)


class WholePolicy:
    def next(self, log, t: int, closed: int, ledger=None) -> int:  # noqa: ANN001
        return closed


class RowBudgetPolicy:
    """The longest interval of about `rows` changes, from the log's manifest."""

    def __init__(self, rows: int):
        self.rows = rows

    def next(self, log, t: int, closed: int, ledger=None) -> int:  # noqa: ANN001
        lo, hi = t + 1, closed
        while lo < hi:
            mid = (lo + hi + 1) // 2
            if log.rows_in(t, mid) <= self.rows:
                lo = mid
            else:
                hi = mid - 1
        return min(lo, closed)


class TimePolicy:
    """Intervals of real time: up to the last commit within `seconds` after the interval's first commit."""

    def __init__(self, commits, seconds: float):  # noqa: ANN001
        self.commits, self.seconds = commits, seconds

    def next(self, log, t: int, closed: int, ledger=None) -> int:  # noqa: ANN001
        return self.commits.seq_within(t, self.seconds, closed)


class RatePolicy:
    """Widens or narrows the interval so that a query takes about target_ms, by how long the last one took. A query is reacted to once."""

    def __init__(self, target_ms: float, width: int = 16):
        self.target_ms, self.width, self._seen = target_ms, width, 0

    def next(self, log, t: int, closed: int, ledger=None) -> int:  # noqa: ANN001
        if ledger and len(ledger.rows) > self._seen and ledger.rows[-1].wall_ms > 0:
            self._seen = len(ledger.rows)
            self.width = max(1, min(4 * self.width, math.floor(self.width * self.target_ms / ledger.rows[-1].wall_ms)))
        return min(closed, t + self.width)


def suspended(sink: Sink) -> bool:
    """Whether somebody has asked propagation to pause; asked before each step."""
    control = getattr(sink, "control", None)
    return bool(control) and control.paused(sink.name, "propagate")


class UniformPacer:
    """One interval for all relations: after every full step the delta is complete up to its end. A pacer over a stored delta goes on
    where an earlier process stopped."""

    def __init__(self, sink: Sink, t0: int, policy):  # noqa: ANN001
        self.sink, self.policy = sink, policy
        self.hwm: int = (sink.resume() or {"hwm": t0})["hwm"]
        self.trace: list[int] = []

    def step(self) -> bool:
        if suspended(self.sink):
            return False
        self.sink.begin_step()
        closed = self.sink.journal("closed", self.sink.clock.closed)
        if self.hwm >= closed:
            self.sink.end_step({"hwm": self.hwm})
            return False
        # the busiest relation bounds the interval
        to = self.sink.journal("to", lambda: min(self.policy.next(log, self.hwm, closed, self.sink.ledger) for log in self.sink.view.logs))
        delta_corrected(self.sink, whole(self.sink.view.n), (self.hwm,) * self.sink.view.n, to)
        self.hwm = to
        self.trace.append(to)
        self.sink.end_step({"hwm": self.hwm})
        return True

    def run_until(self, t: int) -> None:
        while self.hwm < t and self.step():
            pass


@dataclass(frozen=True)
class Forward:
    """An executed forward query: position, changes (lo, hi], and the commit it ran at."""

    position: int
    lo: int
    hi: int
    ran: int


class StaggeredPacer:
    """An interval for each relation. The position that is furthest behind goes next; what its query sees of others beyond
    what they have propagated is taken back according to the ownership:

    * vector: at once, from all others, to the vector of their progress. Exact for any number of positions.
    * deferred2: only against lower positions' queries that reach into its changes, in the widest rectangles. Exact for
      one and two positions.
    * boxes: the same for any number of positions, by inclusion and exclusion over the boxes that lower positions' queries
      really cover. Exact, with many queries.
    * printed: deferred2's rule for more positions. Not exact there; for comparison only.
    """

    def __init__(self, sink: Sink, t0: int, policies: list, ownership: str = "auto", allow_inexact: bool = False):
        n = sink.view.n
        if ownership == "auto":
            ownership = "deferred2" if n <= 2 else "vector"
        if ownership == "deferred2" and n > 2:
            raise ValueError("deferred2 is exact for at most two positions: use vector or boxes")
        if ownership == "printed" and n > 2 and not allow_inexact:
            raise ValueError("printed is not exact for three or more positions")
        self.sink, self.policies, self.ownership = sink, policies, ownership
        self.progress, self.open = [t0] * n, []
        self.complete = [t0] * n
        if state := sink.resume():
            if state["ownership"] != ownership:
                raise ValueError(f"the stored delta was propagated by {state['ownership']}, not {ownership}")
            self.progress, self.complete, self.open = state["progress"], state["complete"], [Forward(*f) for f in state["open"]]
        self.trace: list[tuple] = []

    def _state(self) -> dict:
        return {"hwm": self.hwm, "ownership": self.ownership, "progress": self.progress, "complete": self.complete, "open": [[f.position, f.lo, f.hi, f.ran] for f in self.open]}

    @property
    def n(self) -> int:
        return len(self.progress)

    @property
    def hwm(self) -> int:
        """The view delta is complete up to here."""
        return min(self.progress) if self.ownership == "vector" else min(self.complete)

    def retire_forwards(self, t: int) -> None:
        """Forget queries that no later correction meets: they ran at or before the least progress."""
        self.open = [f for f in self.open if f.ran > t]
        self.complete = [min((f.lo for f in self.open if f.position == i), default=self.progress[i]) for i in range(self.n)]

    def next_breakpoint(self, i: int, t: int) -> int | None:
        """Until where a correction of position i beginning at t can be one rectangle."""
        return min((f.ran for f in self.open if f.position < i and f.ran > t), default=None)

    def overlap_start(self, j: int, t: int) -> int:
        """Position j's changes after this were, or will be, joined with changes of commit t of higher positions."""
        return min((f.lo for f in self.open if f.position == j and f.ran >= t), default=self.progress[j])

    def step(self) -> bool:
        if suspended(self.sink):
            return False
        self.sink.view.measure()
        i = min(range(self.n), key=lambda k: (self.progress[k], k))
        self.sink.begin_step()
        a, closed = self.progress[i], self.sink.journal("closed", self.sink.clock.closed)
        if a >= closed:
            self.sink.end_step(self._state())
            return False
        self.retire_forwards(a)
        b = self.sink.journal("to", lambda: self.policies[i].next(self.sink.view.logs[i], a, closed, self.sink.ledger))
        forward = whole(self.n).with_window(i, a, b)
        empty = forward.is_empty(self.sink.view)
        ran = self.sink.journal("ran", self.sink.clock.closed) if empty else self.sink.run(forward, b)
        if not empty:
            getattr(self, f"_correct_{self.ownership}")(i, a, b, ran, forward)
        if self.ownership != "vector" and i < self.n - 1:
            self.open.append(Forward(i, a, b, ran))
        self.progress[i] = b
        self.retire_forwards(min(self.progress))
        self.trace.append((i, a, b, ran, self.hwm))
        self.sink.end_step(self._state())
        return True

    def run_until(self, t: int) -> None:
        while self.hwm < t and self.step():
            pass

    def _correct_vector(self, i: int, a: int, b: int, ran: int, forward: Term) -> None:
        if self.n > 1:
            tau = tuple(None if k == i else self.progress[k] for k in range(self.n))
            delta_corrected(self.sink, forward.negated(), tau, ran)

    def _correct_deferred2(self, i: int, a: int, b: int, ran: int, forward: Term) -> None:
        while i > 0 and a < b:
            to = min(b, self.next_breakpoint(i, a) or b)
            piece = whole(self.n).with_window(i, a, to).negated()
            tau = tuple(None if k == i else self.overlap_start(k, to) if k < i else ran for k in range(self.n))
            delta_corrected(self.sink, piece, tau, ran)
            a = to

    _correct_printed = _correct_deferred2

    def _correct_boxes(self, i: int, a: int, b: int, ran: int, forward: Term) -> None:
        # what each lower position's queries cover: its own changes, and how far the other axes reach
        reach = {j: [(f.lo, f.hi, f.ran) for f in self.open if f.position == j] + [(self.progress[j], ran, ran)] for j in range(i)}
        for size in range(1, i + 1):
            for lower in combinations(range(i), size):
                for chosen in product(*(reach[j] for j in lower)):
                    limit = min([ran, *(e for _, _, e in chosen)])
                    windows = {i: (a, min(b, limit))} | {j: (lo, min(hi, limit)) for j, (lo, hi, _) in zip(lower, chosen)}
                    # a query's own axis is not limited by its own run
                    for j, (lo, hi, e) in zip(lower, chosen):
                        others = [ran, *(x for k, (_, _, x) in zip(lower, chosen) if k != j)]
                        windows[j] = (lo, min(hi, *others))
                    if any(lo >= hi for lo, hi in windows.values()):
                        continue
                    term = Term(tuple(Window(*windows[k]) if k in windows else None for k in range(self.n)), -1 if size % 2 else 1, "correction")
                    if term.is_empty(self.sink.view):
                        continue
                    saw = self.sink.run(term, limit)
                    base = term.base_positions()
                    if base and limit < saw:
                        delta_corrected(self.sink, term.negated(), tuple(limit if k in base else None for k in range(self.n)), saw)


class CascadeView:
    """A view as a chain of two-way views, each kept by the exact two-position rule; the finished delta of one is the change log
    of the next, so no query has more than two operands. Costs the intermediate results."""

    def __init__(self, levels, catalog, make_sink, policies, t0: int = 0):  # noqa: ANN001
        """levels: ViewSpecs of two positions; a level's relation may be the name of an earlier level."""
        self.levels, self.catalog, self.make_sink, self.policies, self.t0 = levels, catalog, make_sink, policies, t0

    def run_until(self, t: int):  # noqa: ANN201
        """The last level's history up to t (the initial state at t0 and all changes), net by commit."""
        from ..operators.algebra import SEQ, net_effect, plus
        from ..sources.changelog import ChangeLog
        from .spec import BoundView

        known = dict(self.catalog)
        self.sinks = []
        for spec in self.levels:
            view = BoundView(spec, known)
            sink = self.make_sink(view)
            pacer = StaggeredPacer(sink, self.t0, list(self.policies), "deferred2")
            pacer.run_until(t)
            start = whole(view.n).evaluate(view, (self.t0,) * view.n)
            from pyspark.sql import functions as F

            done = sink.rows().where(F.col(SEQ) <= pacer.hwm)
            known[spec.name] = ChangeLog(net_effect(plus(start.withColumn(SEQ, F.lit(self.t0).cast("long")), done), keep_seq=True), spec.name)
            self.sinks.append(sink)
        return known[self.levels[-1].name]
