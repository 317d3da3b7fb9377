"""What asynchronous maintenance is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.algebra import SEQ, net_effect, plus
from ..plans.clock import CommitClock
from ..plans.correct import Sink, delta_corrected
from ..plans.fuse import fused
from ..plans.ledger import Ledger
from ..plans.pacing import FixedPolicy, StaggeredPacer, UniformPacer
from ..plans.spec import BoundView
from ..plans.sync import delta_subset_expansion, delta_telescoped, subset_terms, telescoped_terms
from ..plans.term import whole


def full_refresh(view: BoundView, t: int) -> DataFrame:
    """The view's state at t, computed anew."""
    return net_effect(whole(view.n).evaluate(view, (t,) * view.n))


def delta_by(method: str, view: BoundView, a: int, b: int) -> DataFrame:
    """Raw view delta (a, b] by subset, telescoped, telescoped_timed, compensated (all at a pin of b) or pinned."""
    if method == "subset":
        return delta_subset_expansion(view, a, b)
    if method in ("telescoped", "telescoped_timed"):
        return delta_telescoped(view, a, b, timed=method == "telescoped_timed")
    sink = Sink(view, CommitClock(b), method=method)
    delta_corrected(sink, whole(view.n), (a,) * view.n, b)
    return sink.rows()


def refresh_atomic(view: BoundView, state: DataFrame, a: int, b: int, method: str = "subset") -> DataFrame:
    """State at b from the state at a in one job, with nothing kept; the whole cost falls at b."""
    return net_effect(plus(state, delta_by(method, view, a, b)))


def refresh_per_commit(view: BoundView, a: int, b: int, fuse: int = 1) -> DataFrame:
    """A delta inside every transaction: as many subset expansions as commits, read here in one pass. fuse > 1 takes that many commits at once."""
    runs = [(t, min(b, s + fuse)) for s in range(a, b, fuse) for t in subset_terms(view.n, s, min(b, s + fuse)) if not t.is_empty(view)]
    return fused(view, runs) if runs else delta_subset_expansion(view, a, a)


def propagate_then_apply(view: BoundView, state: DataFrame, a: int, b: int, apply_at: int) -> DataFrame:
    """Propagation still at b, in one step, but the result is kept and applied later, up to any commit in between."""
    delta = delta_subset_expansion(view, a, b).where(F.col(SEQ) <= apply_at)
    return net_effect(plus(state, delta))


def compare_methods(view: BoundView, a: int, b: int) -> Ledger:
    """Queries of one delta by each method, as a ledger without running them. Compensated queries each run at a later commit; pinned
    ones all at one commit after b (at b itself they are those of subset expansion)."""
    ledger = Ledger()
    size = lambda t, tau: sum(view.logs[i].rows_in(*((o.lo, o.hi) if o else (-1, tau[i]))) for i, o in enumerate(t.operands))
    for t in subset_terms(view.n, a, b):
        ledger.record(view.spec.name, "subset", t, b, b, rows_in=size(t, (b,) * view.n))
    for t, tau in telescoped_terms(view.n, a, b):
        ledger.record(view.spec.name, "telescoped", t, b, b, rows_in=size(t, tau))
    for method, now in (("compensated", b), ("pinned", b + 1)):
        sink = Sink(view, _Ticking(now) if method == "compensated" else CommitClock(now), ledger, method)
        sink.write = lambda term, pin: {}
        delta_corrected(sink, whole(view.n), (a,) * view.n, b, skip_empty=False)
    return ledger


class _Ticking(CommitClock):
    """One more commit for each query."""

    def pin(self) -> int:
        self.now += 1
        return self.now


def compare_pacers(view: BoundView, t: int, width: int, widths: list[int], start: int = 0, dry: bool = True) -> tuple[Ledger, dict]:
    """Uniform against staggered propagation to the same mark, with the same newest commit; dry: count and size only."""
    ledger, pacers = Ledger(), {}
    for method in ("uniform", "staggered"):
        sink = Sink(view, CommitClock(t), ledger, method)
        if dry:
            sink.write = lambda term, pin: {}
        p = UniformPacer(sink, start, FixedPolicy(width)) if method == "uniform" else StaggeredPacer(sink, start, [FixedPolicy(w) for w in widths])
        p.run_until(t)
        pacers[method] = p
    return ledger, pacers
