"""Select-project-join views: positions, join conditions, filter and projection, all as SQL expressions over aliases."""

from __future__ import annotations

import re
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.algebra import SEQ, W, net_effect
from ..sources.changelog import ChangeLog

_RANDOM = re.compile(r"\b(rand|randn|uuid|shuffle|current_timestamp|current_date|now|monotonically_increasing_id|input_file_name|spark_partition_id)\s*\(|\bcurrent_(timestamp|date)\b", re.I)


@dataclass(frozen=True)
class ViewSpec:
    """A view. positions: (alias, relation); on and where: conditions over alias.column; select: output name -> expression."""

    name: str
    positions: tuple[tuple[str, str], ...]
    select: dict[str, str]
    on: tuple[str, ...] = ()
    where: str | None = None

    @property
    def n(self) -> int:
        return len(self.positions)

    @property
    def aliases(self) -> list[str]:
        return [a for a, _ in self.positions]

    def aliases_in(self, condition: str) -> set[str]:
        return {a for a in re.findall(r"\b([A-Za-z_]\w*)\.", condition) if a in self.aliases}

    @cached_property
    def _needed(self) -> dict[str, list[str]]:
        every = " ".join([*self.on, self.where or "", *self.select.values()])
        return {a: sorted(set(re.findall(rf"\b{a}\.(\w+)", every))) for a in self.aliases}

    def columns_for(self, position: int) -> list[str]:
        """Columns of a relation that the view looks at."""
        return self._needed[self.aliases[position]]

    def validate(self, logs: list[ChangeLog]) -> None:
        """Refuse what the methods are not exact for."""
        for text in [*self.on, self.where or "", *self.select.values()]:
            if W in text or SEQ in text:
                raise ValueError(f"{self.name}: conditions and projections may not use {W} or {SEQ}: {text}")
            if _RANDOM.search(text):
                raise ValueError(f"{self.name}: not deterministic: {text}")
        if any(name.startswith("__") for name in self.select):
            raise ValueError(f"{self.name}: names beginning with __ are reserved")
        for i, log in enumerate(logs):
            for c in self.columns_for(i):
                if c not in log.columns:
                    raise ValueError(f"{self.name}: {log.name} has no column {c}")
                if isinstance(log.df.schema[c].dataType, T.MapType):
                    raise ValueError(f"{self.name}: a map can't be compared: {log.name}.{c}")


class BoundView:
    """A view with the change logs of its positions."""

    def __init__(self, spec: ViewSpec, catalog, net_relations: bool = False, net_changes: bool = False, broadcast_bytes: int = 32 << 20, fans_out: bool = False) -> None:  # noqa: ANN001
        """net_relations: net a relation before it is joined. Results mean the same either way; it pays where a log has many rows
        that cancel and no checkpoint, and costs a shuffle of the relation in every query. net_changes: the same for windows,
        by commit; it pays for keys that change often within a commit. broadcast_bytes: a window of at most so many bytes, by the manifest's rows and
        the planner's statistics of the columns that the view looks at, is broadcast, so that the relation that it meets is not
        shuffled; larger ones are left to the planner. fans_out: the view has many more rows than its relations, so when queries
        are read together, the largest relation is spread over tasks by what the view shows of it before it is joined, as many as
        the results ask for; each task then nets its own results, and they are not shuffled."""
        self.broadcast_bytes, self.fans_out = broadcast_bytes, fans_out
        self.spec, self.net_relations, self.net_changes = spec, net_relations, net_changes
        self.logs: list[ChangeLog] = [catalog[r] for _, r in spec.positions]
        spec.validate(self.logs)
        self._row_bytes: dict[int, float] = {}
        self._spread: dict[int, tuple] = {}

    @property
    def spark(self) -> SparkSession:
        return self.logs[0].df.sparkSession

    def measure(self) -> None:
        """Count the changes of logs without a manifest, at the same time."""
        todo = list({id(log): log for log in self.logs if log._extents is None and type(log) is ChangeLog}.values())
        if len(todo) > 1:
            with ThreadPoolExecutor(len(todo)) as pool:
                list(pool.map(ChangeLog.extents, todo))

    def row_bytes(self, i: int) -> float:
        """Bytes of a row of a position's changes in memory, estimated high: four times what the planner says of its files."""
        if i not in self._row_bytes:
            frame = self.logs[i].df.select(*self.spec.columns_for(i), W, SEQ)
            size = int(frame._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
            self._row_bytes[i] = 4 * size / max(1, sum(n for n, _, _ in self.logs[i].extents().values()))
        return self._row_bytes[i]

    @property
    def n(self) -> int:
        return self.spec.n

    def relation(self, i: int, t: int) -> DataFrame:
        """A position's relation at commit t, with a null commit."""
        return (self.logs[i].as_of if self.net_relations else self.logs[i].signed_at)(t, self.spec.columns_for(i))

    def changes(self, i: int, lo: int, hi: int) -> DataFrame:
        """A position's changes of the commits in (lo, hi]."""
        df = self._placed(i, self.logs[i].window(lo, hi, self.spec.columns_for(i)))
        df = net_effect(df, keep_seq=True) if self.net_changes else df
        return F.broadcast(df) if self._is_small(i, lo, hi) else df

    def history(self, i: int, t: int, since: int) -> DataFrame:
        """A position's signed rows up to t with their commits; those before `since` may be netted."""
        df = self._placed(i, self.logs[i].history(t, self.spec.columns_for(i), since))
        df = net_effect(df, keep_seq=True) if self.net_relations else df
        return F.broadcast(df) if self._spread and self._is_small(i, -1, t) else df

    def _is_small(self, i: int, lo: int, hi: int) -> bool:
        return i not in self._spread and self.logs[i].rows_in(lo, hi) * self.row_bytes(i) <= self.broadcast_bytes

    def _placed(self, i: int, df: DataFrame) -> DataFrame:
        return df.repartition(self._spread[i][0], *self._spread[i][1]) if i in self._spread else df

    def spread(self, i: int, parts: int) -> None:
        """From now on a position's rows are spread over so many tasks by the columns that the view shows of it, and are the side of joins that stays
        in place."""
        shown = [m[1] for e in self.spec.select.values() if (m := re.fullmatch(rf"\s*{self.spec.aliases[i]}\.(\w+)\s*", e))]
        self._spread = {i: (parts, shown)}

    def join(self, operands: dict[int, DataFrame], first: int) -> DataFrame:
        """All operands joined, beginning with the position `first` and going along the join graph, so that two whole
        relations never meet before a change does."""
        spec, todo, conditions = self.spec, set(operands) - {first}, list(spec_conditions(self.spec))
        have = {spec.aliases[first]}
        out = operands[first].alias(spec.aliases[first])
        while todo:
            linked = [i for i in sorted(todo) if any(spec.aliases[i] in used and used <= have | {spec.aliases[i]} and len(used) > 1 for _, used in conditions)]
            i = linked[0] if linked else min(todo)
            todo.remove(i)
            have.add(spec.aliases[i])
            ready = [c for c, used in conditions if used <= have]
            conditions = [(c, used) for c, used in conditions if not used <= have]
            right = operands[i].alias(spec.aliases[i])
            out = out.join(right, F.expr(" AND ".join(f"({c})" for c in ready)), "inner") if ready else out.crossJoin(right)
        return out.where(" AND ".join(f"({c})" for c, _ in conditions)) if conditions else out

    def project(self, joined: DataFrame, weight, seq) -> DataFrame:  # noqa: ANN001
        chosen = joined.where(self.spec.where) if self.spec.where else joined
        return chosen.select(*[F.expr(e).alias(name) for name, e in self.spec.select.items()], weight.cast("long").alias(W), seq.cast("long").alias(SEQ))


def spec_conditions(spec: ViewSpec) -> list[tuple[str, set[str]]]:
    return [(c, spec.aliases_in(c)) for c in spec.on]


def history_join_sql(spec: ViewSpec, log_sql, upto: str | None = None) -> str:  # noqa: ANN001
    """SQL for the complete, net change log of the view: all logs joined, weights multiplied, the latest commit kept.
    It needs no propagation method and is their oracle. log_sql(relation) gives a log's SELECT."""
    weight = " * ".join(f"{a}.__w" for a in spec.aliases)
    seqs = [f"{a}.__seq" for a in spec.aliases]
    seq = seqs[0] if len(seqs) == 1 else f"greatest({', '.join(seqs)})"
    source = ", ".join(f"({log_sql(r)}) {a}" for a, r in spec.positions)
    conditions = [*spec.on, *([spec.where] if spec.where else [])]
    inner = f"SELECT {', '.join(f'{e} AS {n}' for n, e in spec.select.items())}, {weight} AS w, {seq} AS seq FROM {source}" + (f" WHERE {' AND '.join(f'({c})' for c in conditions)}" if conditions else "")
    names = ", ".join(spec.select)
    return f"SELECT {names}, CAST(sum(w) AS BIGINT) AS cnt, CAST(seq AS BIGINT) AS seq FROM ({inner}) GROUP BY {names}, seq HAVING sum(w) <> 0"


def delta_sql(history: str, a: int, b: int) -> str:
    return f"SELECT * FROM ({history}) WHERE seq > {a} AND seq <= {b}"


def state_sql(spec: ViewSpec, history: str, t: int) -> str:
    names = ", ".join(spec.select)
    return f"SELECT {names}, CAST(sum(cnt) AS BIGINT) AS cnt FROM ({history}) WHERE seq <= {t} GROUP BY {names} HAVING sum(cnt) <> 0"
