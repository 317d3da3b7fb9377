"""Deltas in one step, from one state to another: subset expansion and telescoping."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.algebra import SEQ, W, plus
from .spec import BoundView
from .term import Term, Window


def subset_terms(n: int, a: int, b: int) -> list[Term]:
    """A term for each non-empty set of changed positions, over relations as of b; even sets are subtracted."""
    out = []
    for changed in product((True, False), repeat=n):
        if any(changed):
            out.append(Term(tuple(Window(a, b) if c else None for c in changed), 1 if sum(changed) % 2 else -1, "forward" if sum(changed) == 1 else "correction"))
    return out


def _run(view: BoundView, terms: list[tuple[Term, tuple]], rule: str, skip_empty: bool) -> DataFrame:
    view.measure()
    some = [(t, tau) for t, tau in terms if not (skip_empty and t.is_empty(view))] or terms[:1]
    return plus(*[t.evaluate(view, tau, rule) for t, tau in some])


def delta_subset_expansion(view: BoundView, a: int, b: int, rule: str = "min", skip_empty: bool = True) -> DataFrame:
    """2^n - 1 queries over the state at b. With the min rule a timed delta: every part of it is right."""
    return _run(view, [(t, (b,) * view.n) for t in subset_terms(view.n, a, b)], rule, skip_empty)


def telescoped_terms(n: int, a: int, b: int) -> list[tuple[Term, tuple]]:
    return [(Term(tuple(Window(a, b) if j == i else None for j in range(n))), tuple(a if j < i else b for j in range(n))) for i in range(n)]


def delta_telescoped(view: BoundView, a: int, b: int, timed: bool = False, skip_empty: bool = True) -> DataFrame:
    """n queries: position i's changes, relations to the left as of a, to the right as of b. Right from a to b, not in between.

    With timed, operands to the right keep the commits of their changes in (a, b] and a result takes the greatest
    commit: still n queries, and every part of the delta is right. Both need histories to read old states from.
    """
    if not timed:
        return _run(view, telescoped_terms(view.n, a, b), "min", skip_empty)
    view.measure()
    out, spec = [], view.spec
    for i in range(view.n):
        if skip_empty and view.logs[i].is_empty(a, b) and (out or i < view.n - 1):
            continue
        frames = {}
        for j, log in enumerate(view.logs):
            columns = spec.columns_for(j)
            if j == i:
                frames[j] = log.window(a, b, columns)
            else:
                state = view.relation(j, a)
                frames[j] = state if j < i else plus(state, log.window(a, b, columns))
        joined = view.join(frames, i)
        weight = F.col(f"{spec.aliases[0]}.{W}")
        for alias in spec.aliases[1:]:
            weight = weight * F.col(f"{alias}.{W}")
        seqs = [F.col(f"{spec.aliases[j]}.{SEQ}") for j in range(i, view.n)]
        out.append(view.project(joined, weight, F.greatest(*seqs) if len(seqs) > 1 else seqs[0]))
    return plus(*out)


def query_counts(n: int) -> dict[str, int]:
    """Queries of one delta of an n-way view: subset expansion, telescoped, compensated, compensated at one pinned commit."""
    f = 0
    for k in range(1, n + 1):
        f = k * (1 + f)
    return {"subset": 2**n - 1, "telescoped": n, "compensated": f, "pinned": n * 2 ** (n - 1)}
