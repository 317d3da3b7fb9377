"""Many propagation queries in one pass over the relations.

A query takes, of every log, the rows of an interval of commits: a change window, or everything up to its pin. So a combination of
log rows that joins is a result of exactly those queries in whose intervals its commits lie. All combinations with a change after the
first window's beginning are joined once and then meet the list of queries, which is small and broadcast. Rows are those of the separate
queries, also those that cancel, but that queries of the same operands are one, with the sum of their signs, and so are
queries of changes alone whose windows are adjacent.

The changed combinations D of k positions follow from those of k - 1: D joined with the next relation, and the next relation's changes joined
with what the others were before. Positions go from small to large relations along the join graph, so the largest one is read as a
whole once, to meet the changes of all others. Before D meets a large relation it is written and its rows are counted: a D of bounded size is
broadcast, so that the relation is not shuffled.
"""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.algebra import SEQ, W
from ..shared import shared_folder
from .spec import BoundView
from .term import Term, combine_seq, merge_terms

#: Below every commit.
_BEGIN = -1
#: Merging looks at all pairs of queries; longer lists are left as they are.
_MERGED = 200
#: A relation of so many bytes is worth a count of what it is to meet.
LARGE_BYTES = 64 << 20
#: Combinations for a task, where a view fans out.
TASK_ROWS = 1 << 22
_EQUAL = re.compile(r"\s*(\w+)\.(\w+)\s*=\s*(\w+)\.(\w+)\s*")


class _Flat:
    """Operands whose columns are named alias__column, so that unions keep them apart, and expressions over these names."""

    def __init__(self, view: BoundView):
        self.view, self.aliases = view, view.spec.aliases
        self._names = re.compile(rf"'(?:[^'\\]|\\.)*'|\b({'|'.join(map(re.escape, self.aliases))})\.(\w+)")  # literals stay
        self.conditions = [(self.text(c), view.spec.aliases_in(c)) for c in view.spec.on]

    def text(self, expression: str) -> str:
        return self._names.sub(lambda m: f"`{m[1]}__{m[2]}`" if m[1] else m[0], expression)

    def named(self, i: int, df: DataFrame) -> DataFrame:
        return df.select(*[F.col(c).alias(f"{self.aliases[i]}__{c}") for c in self.view.spec.columns_for(i)], F.col(W).alias(f"__w{i}"), F.col(SEQ).alias(f"__s{i}"))

    def linked(self, have: set[int], i: int) -> bool:
        names = {self.aliases[j] for j in have}
        return any(self.aliases[i] in used and len(used) > 1 and used <= names | {self.aliases[i]} for _, used in self.conditions)

    def join(self, left: DataFrame, have: set[int], i: int, right: DataFrame) -> DataFrame:
        """left (positions `have`) and position i, by all conditions that both together fulfil for the first time."""
        before, now = {self.aliases[j] for j in have}, {self.aliases[j] for j in have} | {self.aliases[i]}
        ready = [c for c, used in self.conditions if used <= now and not used <= before]
        return left.join(right, F.expr(" AND ".join(f"({c})" for c in ready))) if ready else left.crossJoin(right)

    def order(self, sizes: list[int]) -> list[int]:
        """From small to large, each linked to those before it where that is possible."""
        out = [min(range(len(sizes)), key=lambda i: (sizes[i], i))]
        while len(out) < len(sizes):
            rest = [i for i in range(len(sizes)) if i not in out]
            near = [i for i in rest if self.linked(set(out), i)] or rest
            out.append(min(near, key=lambda i: (sizes[i], i)))
        return out


def _single(flat: _Flat, i: int, df: DataFrame) -> DataFrame:
    """Conditions of one position alone."""
    own = [c for c, used in flat.conditions if used == {flat.aliases[i]}]
    return df.where(" AND ".join(f"({c})" for c in own)) if own else df


def _counted(view: BoundView, changed: DataFrame, have: set[int]) -> DataFrame:
    """Written and counted; broadcast if it is small."""
    path = f"{shared_folder(view.spark)}/changed"
    changed.write.parquet(path)
    again = view.spark.read.schema(changed.schema).parquet(path)
    return F.broadcast(again) if again.count() * sum(view.row_bytes(i) for i in have) <= view.broadcast_bytes else again


def most_combinations(view: BoundView, begin: int, reach: list[int]) -> int:
    """At least as many as changed_combinations has: log rows are counted by the columns that conditions hold equal, and every other condition
    is taken to hold."""
    equal = [m.groups() for c in view.spec.on if (m := _EQUAL.fullmatch(c)) and m[1] != m[3] and {m[1], m[3]} <= set(view.spec.aliases)]
    counted = None
    for a, log, t in zip(view.spec.aliases, view.logs, reach):
        columns = sorted({c for x, c, y, d in equal for x, c in ((x, c), (y, d)) if x == a})
        keys = [F.col(c).alias(f"{a}__{c}") for c in columns]
        rows = log.history(t, columns or None, begin).groupBy(*keys).agg(F.count("*").cast("double").alias(f"n_{a}"), F.count_if(F.col(SEQ) <= begin).cast("double").alias(f"old_{a}"))
        if counted is None:
            counted = rows
            continue
        ready = [F.col(f"{x}__{c}") == F.col(f"{y}__{d}") for x, c, y, d in equal if f"{x}__{c}" in counted.columns + rows.columns and f"{y}__{d}" in counted.columns + rows.columns and a in (x, y)]
        counted = counted.join(rows, reduce(lambda p, q: p & q, ready)) if ready else counted.crossJoin(rows)
    times = lambda kind: reduce(lambda x, y: x * y, [F.col(f"{kind}_{a}") for a in view.spec.aliases])
    return int(counted.agg(F.sum(times("n") - times("old"))).first()[0] or 0)


def changed_combinations(view: BoundView, begin: int, reach: list[int]) -> DataFrame:
    """All combinations of log rows up to `reach` (by position) that join and of which at least one is after `begin`, with weights __w<i> and
    commits __s<i>."""
    flat, n = _Flat(view), view.n
    sizes = [view.logs[i].rows_in(_BEGIN, reach[i]) for i in range(n)]
    order = flat.order(sizes)
    if view.fans_out:
        view.spread(order[-1], 1 + most_combinations(view, begin, reach) // TASK_ROWS)
    window = lambda i: _single(flat, i, flat.named(i, view.changes(i, begin, reach[i])))
    relation = lambda i, t: _single(flat, i, flat.named(i, view.history(i, t, begin)))
    quiet = [view.logs[i].is_empty(begin, reach[i]) for i in range(n)]
    changed, have = None, set()
    for k, i in enumerate(order):
        parts = []
        if changed is not None:
            large = sizes[i] * view.row_bytes(i) > LARGE_BYTES
            parts.append(flat.join(_counted(view, changed, have) if large else changed, have, i, relation(i, reach[i])))
        if not quiet[i] or (changed is None and k == n - 1):
            out, met, todo = window(i), {i}, [j for j in reversed(order[:k])]
            while todo:
                j = next((x for x in todo if flat.linked(met, x)), todo[0])
                todo.remove(j)
                out = flat.join(out, met, j, relation(j, begin))
                met.add(j)
            parts.append(out)
        have.add(i)
        if parts:
            changed = reduce(DataFrame.unionByName, parts)
    return changed


def fused(view: BoundView, runs: list[tuple[Term, int]], rule: str = "min") -> DataFrame:
    """The rows of all queries (term, pin) together. Every query has a change window."""
    n, flat = view.n, _Flat(view)
    begin = min(o.lo for t, _ in runs for o in t.operands if o is not None)
    reach = [max(t.operands[i].hi if t.operands[i] else pin for t, pin in runs) for i in range(n)]
    merged: dict[tuple, int] = {}
    # queries of changes alone do not depend on when they run: adjacent ones are one
    alone = [t for t, _ in runs if not t.base_positions()]
    alone = [(t, 0) for t in (merge_terms(alone) if len(alone) <= _MERGED else alone)]
    for t, pin in [*alone, *((t, pin) for t, pin in runs if t.base_positions())]:
        key = tuple(x for o in t.operands for x in ((o.lo, o.hi, True) if o else (_BEGIN, pin, False)))
        merged[key] = merged.get(key, 0) + t.sign
    fields = ", ".join(f"__lo{i} long, __hi{i} long, __d{i} boolean" for i in range(n))
    queries = F.broadcast(view.spark.createDataFrame([(s, *k) for k, s in merged.items() if s], f"__sign long, {fields}"))
    joined = changed_combinations(view, begin, reach)
    for condition in [flat.text(w) for w in [view.spec.where] if w] + [c for c, used in flat.conditions if not used]:
        joined = joined.where(condition)
    weight = reduce(lambda x, y: x * y, [F.col(f"__w{i}") for i in range(n)])
    kept = joined.select(*[F.expr(flat.text(e)).alias(name) for name, e in view.spec.select.items()], weight.alias(W), *[f"__s{i}" for i in range(n)])
    inside = [(F.col(f"__s{i}") > F.col(f"__lo{i}")) & (F.col(f"__s{i}") <= F.col(f"__hi{i}")) for i in range(n)]
    met = kept.join(queries, reduce(lambda x, y: x & y, inside))
    seq = combine_seq([F.when(F.col(f"__d{i}"), F.col(f"__s{i}")) for i in range(n)], rule)
    return met.select(*view.spec.select, (F.col(W) * F.col("__sign")).cast("long").alias(W), seq.cast("long").alias(SEQ))
