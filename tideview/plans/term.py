"""Propagation queries: a signed product of one operand for each position of a view."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.algebra import SEQ, W
from .spec import BoundView


@dataclass(frozen=True)
class Window:
    """Changes of the commits in (lo, hi]."""

    lo: int
    hi: int


Operand = Window | None
"""None: the relation as it is when the query runs."""
VectorTime = tuple  # of int | None, by position


@dataclass(frozen=True)
class Term:
    operands: tuple[Operand, ...]
    sign: int = 1
    kind: str = "forward"

    @property
    def n(self) -> int:
        return len(self.operands)

    def base_positions(self) -> list[int]:
        return [i for i, o in enumerate(self.operands) if o is None]

    def delta_positions(self) -> list[int]:
        return [i for i, o in enumerate(self.operands) if o is not None]

    def with_window(self, i: int, lo: int, hi: int) -> Term:
        return replace(self, operands=(*self.operands[:i], Window(lo, hi), *self.operands[i + 1 :]))

    def negated(self, kind: str = "correction") -> Term:
        return replace(self, sign=-self.sign, kind=kind)

    def is_empty(self, view: BoundView) -> bool:
        """Whether a window surely has no change, by the manifests."""
        return any(o is not None and view.logs[i].is_empty(o.lo, o.hi) for i, o in enumerate(self.operands))

    def evaluate(self, view: BoundView, tau: VectorTime, rule: str = "min") -> DataFrame:
        """The query with each relation as of its own commit of tau."""
        frames, spec = {}, view.spec
        for i, o in enumerate(self.operands):
            frames[i] = view.relation(i, tau[i]) if o is None else view.changes(i, o.lo, o.hi)
        deltas = self.delta_positions()
        first = min(deltas, key=lambda i: view.logs[i].rows_in(self.operands[i].lo, self.operands[i].hi)) if deltas else 0
        joined = view.join(frames, first)
        weight = reduce(lambda x, y: x * y, [F.col(f"{a}.{W}") for a in spec.aliases]) * F.lit(self.sign)
        seq = combine_seq([F.col(f"{spec.aliases[i]}.{SEQ}") for i in deltas], rule)
        return view.project(joined, weight, seq)

    def to_df(self, view: BoundView, pin: int, rule: str = "min") -> DataFrame:
        """The query as it runs at a pinned commit."""
        return self.evaluate(view, (pin,) * self.n, rule)


def combine_seq(seqs: list[Column], rule: str = "min") -> Column:
    """A result's commit: the least (or for the ablation the greatest) of its changes' commits; relations as they stand have none."""
    if not seqs:
        return F.lit(None)
    if len(seqs) == 1:
        return seqs[0]
    return {"min": F.least, "max": F.greatest}[rule](*seqs)


def whole(n: int) -> Term:
    """The view's own query: every operand is the relation."""
    return Term((None,) * n)


def realizable_range(term: Term, tau: VectorTime) -> tuple[int, int | None] | None:
    """Commits [lo, hi] at which the query sees what tau says, when it runs as one transaction over current relations (hi None:
    ever after); None if there is none."""
    base = {tau[i] for i in term.base_positions()}
    newest = max((term.operands[i].hi for i in term.delta_positions()), default=0)
    if not base:
        return newest, None
    if len(base) > 1 or (at := base.pop()) < newest:
        return None
    return at, at


def is_realizable(term: Term, tau: VectorTime, tx: int) -> bool:
    found = realizable_range(term, tau)
    return found is not None and found[0] <= tx and (found[1] is None or tx <= found[1])


def is_synchronous(term: Term, tau: VectorTime, b: int) -> bool:
    """Whether the query can only run at b, not later."""
    found = realizable_range(term, tau)
    return found is not None and found[1] is not None and found[1] <= b


def merge_terms(terms: list[Term]) -> list[Term]:
    """Fewer queries of the same meaning: terms without relations, of one sign, that differ in one position only and there by adjacent
    windows, become one (queries are linear in each operand); two that differ by sign alone cancel."""
    todo, out = list(terms), []
    while todo:
        t, changed = todo.pop(0), True
        while changed and t is not None:
            changed = False
            for k, other in enumerate(todo):
                if t.base_positions() or other.base_positions() or t.n != other.n:
                    continue
                differ = [i for i in range(t.n) if t.operands[i] != other.operands[i]]
                if not differ and t.sign == -other.sign:
                    del todo[k]
                    t, changed = None, True
                    break
                if len(differ) == 1 and t.sign == other.sign:
                    i, (a, b) = differ[0], sorted((t.operands[differ[0]], other.operands[differ[0]]), key=lambda w: w.lo)
                    if a.hi == b.lo:
                        t, changed = t.with_window(i, a.lo, b.hi), True
                        del todo[k]
                        break
        if t is not None:
            out.append(t)
    return out
