"""Asynchronous deltas: queries over relations as they are now, whose excess later queries take back."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.algebra import plus
from .clock import CommitClock
from .fuse import fused
from .ledger import Ledger
from .spec import BoundView
from .term import Term


class Sink:
    """Collects the results of propagation queries as lazy frames. Together they are read in one pass (plans/fuse.py)."""

    def __init__(self, view: BoundView, clock: CommitClock, ledger: Ledger | None = None, method: str = "compensated"):
        self.view, self.clock, self.method = view, clock, method
        self.ledger = ledger or Ledger()
        self.runs: list[tuple[Term, int]] = []

    def journal(self, what: str, decide: Callable[[], int]) -> int:
        """A decision that a repeated step must make again in the same way. Here nothing is repeated."""
        return decide()

    def begin_step(self) -> None:
        self.ledger.step += 1

    def end_step(self, state: dict) -> None:
        """A step is complete; state is what its successor begins from."""

    def resume(self) -> dict | None:
        """The state after the last complete step of an earlier process."""
        return None

    def run(self, term: Term, t_new: int) -> int:
        """Run a query at the newest closed commit; returns that commit."""
        pin = self.journal("pin", self.clock.pin)
        if pin < max((term.operands[i].hi for i in term.delta_positions()), default=0):
            raise ValueError("a window reaches beyond what is captured")
        began = time.perf_counter()
        more = self.write(term, pin)
        rows_in = sum(self.view.logs[i].rows_in(*((o.lo, o.hi) if o else (-1, pin))) for i, o in enumerate(term.operands))
        self.ledger.record(self.view.spec.name, self.method, term, t_new, pin, rows_in=rows_in, wall_ms=(time.perf_counter() - began) * 1000, **more)
        return pin

    def write(self, term: Term, pin: int) -> dict:
        self.runs.append((term, pin))
        return {}

    def frames(self) -> list[DataFrame]:
        """Each query's rows by themselves."""
        return [t.to_df(self.view, pin) for t, pin in self.runs]

    def rows(self, together: bool = True) -> DataFrame:
        """The view delta so far: raw rows, to be netted by the reader."""
        if not self.runs:
            return Term((None,) * self.view.n).to_df(self.view, -1).where(F.lit(False))
        return fused(self.view, self.runs) if together else plus(*self.frames())


def delta_corrected(sink: Sink, term: Term, tau: tuple, t_new: int, skip_empty: bool = True) -> None:
    """Move the relations of a term from their commits in tau to t_new, at any time from t_new on.

    For every relation that is behind, its changes up to t_new replace it and the query runs now. What the others then showed
    beyond the wanted state (to the left their old commit, to the right t_new) is the same problem with the opposite
    sign, one relation fewer, and a later target. The work list takes the place of recursion; it follows from the pins alone, so a
    restarted driver that has them in its journal makes the same list again.
    """
    sink.view.measure()
    work = [(term, tuple(tau), t_new)]
    while work:
        q, start, goal = work.pop()
        behind = [i for i in q.base_positions() if start[i] < goal]
        for i in behind:
            step = q.with_window(i, start[i], goal)
            if skip_empty and step.is_empty(sink.view):
                continue
            ran = sink.run(step, goal)
            wanted = tuple(None if step.operands[j] is not None else start[j] if j < i else goal for j in range(q.n))
            if any(wanted[j] < ran for j in step.base_positions()):
                work.append((step.negated(), wanted, ran))
