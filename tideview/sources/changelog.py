"""Change logs of relations: windows, states, storage by commit bucket with a manifest and checkpoints."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.algebra import SEQ, W, net_effect, payload
from .control import ControlStore
from .files import delete_path

BUCKET = "__bucket"
WIDTH = 64


def bucket_of(seq, width: int):  # noqa: ANN001, ANN201
    """The bucket of a commit (a number or a column): the initial load at commit 0 has one of its own, then `width` commits each."""
    return (seq - 1) // width if isinstance(seq, int) else F.floor((seq - 1) / width)


def buckets_of(a: int, b: int, width: int) -> tuple[int, int]:
    """First and last bucket of the commits in (a, b]."""
    return bucket_of(a + 1, width), bucket_of(b, width)


@dataclass
class ChangeLog:
    """A signed log as a frame. Nothing is read until a result is."""

    df: DataFrame
    name: str = "log"
    _extents: dict | None = field(default=None, repr=False)
    bucket_width: int = WIDTH

    @property
    def columns(self) -> list[str]:
        return payload(self.df)

    def window(self, a: int, b: int, columns: list[str] | None = None) -> DataFrame:
        """Changes of the commits in (a, b]."""
        return self._pick(self.df, columns).where((F.col(SEQ) > a) & (F.col(SEQ) <= b))

    def as_of(self, t: int, columns: list[str] | None = None) -> DataFrame:
        """The bag of rows at commit t, net, with a null commit. A projection before the net effect changes nothing in
        what a view of these columns sees (the laws of the net effect), and keeps unneeded columns out of the shuffle."""
        return net_effect(self.signed_at(t, columns))

    def signed_at(self, t: int, columns: list[str] | None = None) -> DataFrame:
        """The same bag as as_of, as signed rows that are not yet netted, with a null commit. A join is linear, so the net effect of its
        result is the same, and nothing of the relation is shuffled before it meets a change."""
        return self.history(t, columns).withColumn(SEQ, F.lit(None).cast("long"))

    def history(self, t: int, columns: list[str] | None = None, since: int = -1) -> DataFrame:
        """Signed rows whose sum up to any commit of [since, t] is the bag at that commit. A log that keeps checkpoints may
        give rows of commits before `since` netted, at the commit of the checkpoint."""
        return self._pick(self.df, columns).where(F.col(SEQ) <= t)

    def _pick(self, df: DataFrame, columns: list[str] | None) -> DataFrame:
        return df.select(*(columns or self.columns), W, SEQ)

    def extents(self) -> dict[int, tuple[int, int, int]]:
        """Rows, first and last commit by bucket; one aggregation, as many rows as buckets."""
        if self._extents is None:
            self._extents = extents_of(self.df, self.bucket_width)
        return self._extents

    def is_empty(self, a: int, b: int) -> bool:
        """Whether (a, b] surely has no change; from the manifest, so it runs no query."""
        return a >= b or all(lo > b or hi <= a for _, lo, hi in self.extents().values())

    def rows_in(self, a: int, b: int) -> int:
        """Estimate of the changes in (a, b], by share of the buckets' extents."""
        total = 0.0
        for n, lo, hi in self.extents().values():
            overlap = min(b, hi) - max(a, lo - 1)
            if overlap > 0:
                total += n * overlap / (hi - lo + 1)
        return round(total)

    def closed_seq(self) -> int:
        return max((hi for _, _, hi in self.extents().values()), default=0)


def extents_of(df: DataFrame, width: int) -> dict[int, tuple[int, int, int]]:
    rows = df.groupBy(bucket_of(F.col(SEQ), width).alias("b")).agg(F.count("*").alias("n"), F.min(SEQ).alias("lo"), F.max(SEQ).alias("hi")).collect()
    return {int(r["b"]): (r["n"], r["lo"], r["hi"]) for r in rows}


class StoredLog(ChangeLog):
    """A log in files: changes/part=<append>/__bucket=<k>, state/upto=<commit>, and a versioned manifest that says what is visible.

    The manifest has the schema, the extents of every append by bucket, the checkpoints, the closed commit and the vacuum mark. Readers go by
    it alone: files of an append that failed are not seen, and a log that is opened again knows all that it knew.
    """

    def __init__(self, spark: SparkSession, root: str, name: str, width: int = WIDTH):
        self.spark, self.root, self.name = spark, root.rstrip("/"), name
        self.control = ControlStore(spark, f"{self.root}/manifest")
        self.refresh()
        self.bucket_width = self.manifest.get("width", width)

    @classmethod
    def create(cls, spark: SparkSession, root: str, log: ChangeLog, width: int = WIDTH) -> StoredLog:
        out = cls(spark, root, log.name, width)
        out.append(log.df)
        return out

    def refresh(self) -> None:
        """See what other processes have appended."""
        self.manifest, version = self.control.load("log")
        if version != getattr(self, "_version", None):
            self._version, self._frames = version, {}

    def _publish(self, **fields) -> None:  # noqa: ANN003
        self.control.put("log", self.manifest | {"width": self.bucket_width} | fields, self._version)
        self.refresh()

    @property
    def checkpoints(self) -> list[int]:
        return sorted(int(t) for t in self.manifest.get("checkpoints", {}))

    @property
    def vacuumed(self) -> int:
        """Changes up to this commit are gone."""
        return self.manifest.get("vacuumed", -1)

    def extents(self) -> dict[int, tuple[int, int, int]]:
        out: dict[int, tuple[int, int, int]] = {}
        for part in self.manifest.get("parts", {}).values():
            for k, (n, lo, hi) in part.items():
                m = out.get(int(k), (0, lo, hi))
                out[int(k)] = (m[0] + n, min(m[1], lo), max(m[2], hi))
        return out

    def closed_seq(self) -> int:
        return self.manifest.get("closed", super().closed_seq())

    @property
    def _schema(self) -> T.StructType:
        if "schema" not in self.manifest:
            raise ValueError(f"{self.name}: nothing has been appended to {self.root}")
        return T.StructType.fromJson(self.manifest["schema"])

    @property
    def columns(self) -> list[str]:
        return [f.name for f in self._schema.fields if f.name not in (W, SEQ)]

    def _opened(self, what: object, read: Callable[[], DataFrame]) -> DataFrame:
        """A frame of files that never change; their listing is kept as long as the manifest is."""
        if what not in self._frames:
            self._frames[what] = read()
        return self._frames[what]

    def _parts(self, lo: int, hi: int) -> DataFrame:
        """Rows of the appends that have one of these buckets; others are not even listed."""
        schema = self._schema
        some = [f"{self.root}/changes/part={p}" for p, found in self.manifest.get("parts", {}).items() if any(lo <= int(k) <= hi for k in found)]
        if not some:
            return self.spark.createDataFrame([], T.StructType([*schema.fields, T.StructField(BUCKET, T.LongType())]))
        every = T.StructType([*schema.fields, T.StructField("part", T.StringType()), T.StructField(BUCKET, T.LongType())])
        df = self._opened(tuple(some), lambda: self.spark.read.schema(every).option("basePath", f"{self.root}/changes").parquet(*some))
        return df.where((F.col(BUCKET) >= lo) & (F.col(BUCKET) <= hi)).drop("part")

    @property
    def df(self) -> DataFrame:  # type: ignore[override]
        """All changes that are kept."""
        return self.window(self.vacuumed, 1 << 62)

    @df.setter
    def df(self, _: DataFrame) -> None:
        pass

    def append(self, changes: DataFrame, part: str | None = None, closed: int | None = None) -> bool:
        """Add changes. Rows of a bucket go together, in as many tasks as their size asks for (AQE rebalancing), sorted by commit, so that
        row groups have narrow ranges. part: a name that makes the append idempotent; False if it has been made before. closed: the commit up
        to which the log is now complete; by default the greatest one that it has. Only the appended rows are measured."""
        part = part or uuid.uuid4().hex
        known = self.manifest.get("parts", {})
        if part in known:
            return False
        path = f"{self.root}/changes/part={part}"
        changes.withColumn(BUCKET, bucket_of(F.col(SEQ), self.bucket_width)).hint("rebalance", BUCKET).sortWithinPartitions(BUCKET, SEQ).write.mode("overwrite").partitionBy(BUCKET).parquet(path)
        schema = changes.schema
        there = self.spark.read.schema(T.StructType([*schema.fields, T.StructField(BUCKET, T.LongType())])).parquet(path)
        found = extents_of(there, self.bucket_width)
        # nullability as Parquet gives it back
        fields = {"schema": T.StructType([T.StructField(f.name, f.dataType) for f in schema.fields]).jsonValue()} if "schema" not in self.manifest else {}
        self._publish(parts=known | {part: {str(k): list(v) for k, v in found.items()}}, **fields, **({} if closed is None else {"closed": closed}))
        return True

    def close_to(self, commit: int) -> None:
        """Say that the log is complete up to a commit."""
        self._publish(closed=commit)

    def _window(self, a: int, b: int, columns: list[str] | None) -> DataFrame:
        return self._pick(self._parts(*buckets_of(a, b, self.bucket_width)), columns).where((F.col(SEQ) > a) & (F.col(SEQ) <= b))

    def window(self, a: int, b: int, columns: list[str] | None = None) -> DataFrame:
        if a < self.vacuumed:
            raise ValueError(f"{self.name}: changes up to {self.vacuumed} are gone, ({a}, {b}] can't be read")
        return self._window(a, b, columns)

    def checkpoint(self, t: int) -> None:
        """Keep the state at t, so that later states read it and the changes after it."""
        path = f"upto={t}-{uuid.uuid4().hex[:8]}"
        self.as_of(t).drop(SEQ).write.parquet(f"{self.root}/state/{path}")
        self._publish(checkpoints=self.manifest.get("checkpoints", {}) | {str(t): path})

    def history(self, t: int, columns: list[str] | None = None, since: int | None = None) -> DataFrame:
        """The nearest checkpoint (net already, as of its commit) and the changes after it."""
        since = t if since is None else since
        base = max((c for c in self.checkpoints if c <= min(since, t)), default=None)
        if base is None:
            if self.vacuumed >= 0:
                raise ValueError(f"{self.name}: changes up to {self.vacuumed} are gone and no checkpoint up to {since} is left")
            return self._window(-1, t, columns)
        schema = T.StructType([f for f in self._schema.fields if f.name != SEQ])
        path = f"{self.root}/state/{self.manifest['checkpoints'][str(base)]}"
        state = self._opened(path, lambda: self.spark.read.schema(schema).parquet(path)).withColumn(SEQ, F.lit(base).cast("long"))
        return self._pick(state, columns).unionByName(self._window(base, t, columns))

    def signed_at(self, t: int, columns: list[str] | None = None) -> DataFrame:
        return self.history(t, columns).withColumn(SEQ, F.lit(None).cast("long"))

    def vacuum(self, before: int) -> None:
        """Forget changes up to a commit that a checkpoint holds, and checkpoints before it. Windows and states that would need them are refused
        from then on. Files go after the manifest that leaves them out is published."""
        if before not in self.checkpoints:
            raise ValueError("vacuum needs a checkpoint at that commit")
        last = bucket_of(before + 1, self.bucket_width) - 1  # buckets up to this one end at `before` or earlier
        parts = {p: {k: v for k, v in found.items() if int(k) > last} for p, found in self.manifest["parts"].items()}
        gone = [(p, k) for p, found in self.manifest["parts"].items() for k in found if int(k) <= last]
        old = {t: path for t, path in self.manifest["checkpoints"].items() if int(t) < before}
        self._publish(parts=parts, checkpoints={t: p for t, p in self.manifest["checkpoints"].items() if t not in old}, vacuumed=max(before, self.vacuumed))
        for p, k in gone:
            delete_path(self.spark, f"{self.root}/changes/part={p}/{BUCKET}={k}")
        for path in old.values():
            delete_path(self.spark, f"{self.root}/state/{path}")

    def compact(self) -> None:
        """All appends as one, net by commit: fewer files, and fewer rows where changes of a commit cancel."""
        known = self.manifest.get("parts", {})
        part = f"compact-{uuid.uuid4().hex[:12]}"
        path = f"{self.root}/changes/part={part}"
        net = net_effect(self._pick(self._parts(-(1 << 60), 1 << 60), None), keep_seq=True)
        net.withColumn(BUCKET, bucket_of(F.col(SEQ), self.bucket_width)).hint("rebalance", BUCKET).sortWithinPartitions(BUCKET, SEQ).write.partitionBy(BUCKET).parquet(path)
        found = extents_of(self.spark.read.schema(T.StructType([*self._schema.fields, T.StructField(BUCKET, T.LongType())])).parquet(path), self.bucket_width)
        # names of batches stay, without buckets, so that none of them is appended again
        self._publish(parts={p: {} for p in known} | {part: {str(k): list(v) for k, v in found.items()}}, closed=self.closed_seq())
        for p in known:
            delete_path(self.spark, f"{self.root}/changes/part={p}")
