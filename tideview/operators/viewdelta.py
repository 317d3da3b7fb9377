"""The stored view delta and the processes that apply it, apart from the one that makes it."""

from __future__ import annotations

import hashlib
import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.clock import CommitClock
from ..plans.correct import Sink
from ..plans.fuse import fused
from ..plans.spec import BoundView
from ..plans.term import Term, whole
from ..sources.changelog import BUCKET, WIDTH, bucket_of, buckets_of
from ..sources.control import ControlStore
from ..sources.files import delete_path
from .algebra import SEQ, W, negate, net_effect, payload, plus
from .summary import minmax_merge

TS = "__ts"


class ViewDelta(Sink):
    """Results of propagation queries in files, bucketed by commit, that survive the process that makes them.

    Everything that a step decides (its interval, the commit at which each of its queries runs) is written to a journal before it is acted
    upon, and a query's files are visible when its id is in the manifest. A process that starts again takes the pacer's state after the last
    complete step, goes through the unfinished step with the journal's decisions instead of new ones, however far the clock has moved, and skips the
    queries that are there. So nothing is counted twice or left out.
    """

    def __init__(self, view: BoundView, clock: CommitClock, spark: SparkSession, root: str, control: ControlStore, width: int = WIDTH, method: str = "compensated", commits: DataFrame | None = None, together: bool = False):
        """commits: (seq, commit_ts) of all commits; if given, every row also keeps its commit's time. together: the queries of a step, each as of the
        commit that the journal has for it, are run in one pass at the step's end (plans/fuse.py) and stored as one."""
        super().__init__(view, clock, method=method)
        self.together = together
        self._pending: list[tuple[Term, int]] = []
        self.spark, self.root, self.control, self.width, self.commits = spark, root.rstrip("/"), control, width, commits
        self.name = f"{view.spec.name}_delta"
        self.refresh()
        self._done_in_step = 0
        self._place = 0

    # the manifest

    def refresh(self) -> None:
        self._doc, self._version = self.control.load(self.name)

    def _save(self, **fields) -> None:  # noqa: ANN003
        self._doc = self._doc | fields
        self._version = self.control.put(self.name, self._doc, self._version)

    @property
    def terms(self) -> dict[str, dict]:
        return self._doc.get("terms", {})

    @property
    def vacuumed(self) -> int:
        """Rows of commits up to this one are gone."""
        return self._doc.get("vacuumed", -1)

    def hwm(self) -> int:
        """The mark after the last complete step, by whichever process."""
        return ((self.control.get(self.name).get("state")) or {}).get("hwm", 0)

    # steps

    def resume(self) -> dict | None:
        return self._doc.get("state")

    def begin_step(self) -> None:
        super().begin_step()
        self._pending = []
        self._place = self._done_in_step = 0

    def journal(self, what: str, decide: Callable[[], int]) -> int:
        known = self._doc.get("journal", [])
        if self._place < len(known):
            name, value = known[self._place]
            if name != what:
                raise RuntimeError(f"{self.name}: the journal has {name} where the repeated step asks for {what}")
        else:
            value = decide()
            self._save(journal=[*known, [what, value]])
        self._place += 1
        return value

    def end_step(self, state: dict) -> None:
        if self._pending:
            tid = f"s{self._doc.get('step', 0) + 1:06d}all"
            rows, weight = self._bucketed(self._timed(fused(self.view, self._pending)), f"{self.root}/term={tid}")
            windows = [[o for o in t.operands if o is not None] for t, _ in self._pending]
            reach = {"lo": min(o.lo for w in windows for o in w), "hi": max(min(o.hi for o in w) for w in windows)}
            self._pending = []
            self._save(terms=self.terms | {tid: {"rows": rows, "weight": weight, "digest": ""} | reach}, state=state, journal=[], step=self._doc.get("step", 0) + 1)
        elif state != self._doc.get("state") or self._done_in_step:
            self._save(state=state, journal=[], step=self._doc.get("step", 0) + 1)
        elif self._doc.get("journal"):
            self._save(journal=[])
        self._place = self._done_in_step = 0

    # rows

    def _timed(self, df: DataFrame) -> DataFrame:
        return df if self.commits is None else df.join(self.commits.select(F.col("seq").alias(SEQ), F.col("commit_ts").alias(TS)), SEQ, "left").select(*df.columns, TS)

    def _bucketed(self, df: DataFrame, path: str) -> tuple[int, int]:
        """Write rows by commit bucket; how many there are, and how many copies. Counted in the files, not on the way there."""
        df.withColumn(BUCKET, bucket_of(F.col(SEQ), self.width)).hint("rebalance", BUCKET).write.mode("overwrite").partitionBy(BUCKET).parquet(path)
        return tuple(self.spark.read.schema(self._stored()).parquet(path).agg(F.count(F.lit(1)), F.coalesce(F.sum(F.abs(W)), F.lit(0))).first())

    def write(self, term: Term, pin: int) -> dict:
        if self.together:
            self._pending.append((term, pin))
            return {}
        tid = f"s{self._doc.get('step', 0) + 1:06d}q{self._done_in_step:04d}"
        self._done_in_step += 1
        digest = hashlib.sha256(repr((term.operands, term.sign, pin)).encode()).hexdigest()[:16]
        if tid in self.terms:
            if self.terms[tid]["digest"] != digest:
                raise RuntimeError(f"{self.name}: {tid} is another query than the one that is stored")
            return {"rows_out": self.terms[tid]["rows"], "weight": self.terms[tid]["weight"]}
        rows, weight = self._bucketed(self._timed(term.to_df(self.view, pin)), f"{self.root}/term={tid}")
        windows = [o for o in term.operands if o is not None]
        reach = {"lo": min(o.lo for o in windows), "hi": min(o.hi for o in windows)}
        self._save(terms=self.terms | {tid: {"rows": rows, "weight": weight, "digest": digest} | reach})
        return {"rows_out": rows, "weight": weight}

    def schema(self) -> T.StructType:
        return Term((None,) * self.view.n).to_df(self.view, -1).schema

    def _stored(self) -> T.StructType:
        extra = [] if self.commits is None else [T.StructField(TS, self.commits.schema["commit_ts"].dataType)]
        return T.StructType([*self.schema().fields, *extra, T.StructField(BUCKET, T.LongType())])

    def state(self, t: int) -> DataFrame:
        return whole(self.view.n).evaluate(self.view, (t,) * self.view.n)

    def _read(self, some: list[str], times: bool) -> DataFrame:
        names = [*[f.name for f in self.schema().fields], *([TS] if times and self.commits is not None else [])]
        if not some:
            return self.spark.createDataFrame([], self._stored()).select(BUCKET, *names)
        return self.spark.read.schema(self._stored()).option("basePath", self.root).parquet(*[f"{self.root}/term={t}" for t in some]).select(BUCKET, *names)

    def rows(self, times: bool = False) -> DataFrame:
        return self._read([t for t, m in self.terms.items() if m["rows"]], times).drop(BUCKET)

    def window(self, a: int, b: int, times: bool = False) -> DataFrame:
        """View changes of the commits in (a, b]; only queries and buckets that reach into it are read."""
        if a < self.vacuumed:
            raise ValueError(f"{self.name}: rows up to {self.vacuumed} are gone, ({a}, {b}] can't be read")
        lo, hi = buckets_of(a, b, self.width)
        df = self._read([t for t, m in self.terms.items() if m["rows"] and m["lo"] < b and m["hi"] > a], times)
        return df.where((F.col(BUCKET) >= lo) & (F.col(BUCKET) <= hi) & (F.col(SEQ) > a) & (F.col(SEQ) <= b)).drop(BUCKET)

    def _replace(self, kind: str, change: Callable[[DataFrame], DataFrame], **fields) -> None:  # noqa: ANN003
        """Write the rows of all complete steps anew in place of their queries' files. An unfinished step keeps its own."""
        steps = self._doc.get("step", 0)
        old = {t: m for t, m in self.terms.items() if not t.startswith("s") or int(t[1:7]) <= steps}
        tid = f"{kind}-{uuid.uuid4().hex[:12]}"
        rows, weight = self._bucketed(change(self._read([t for t, m in old.items() if m["rows"]], True).drop(BUCKET)), f"{self.root}/term={tid}")
        reach = {"lo": min([m["lo"] for m in old.values()], default=0), "hi": max([m["hi"] for m in old.values()], default=0)}
        self._save(terms={t: m for t, m in self.terms.items() if t not in old} | {tid: {"rows": rows, "weight": weight, "digest": ""} | reach}, **fields)
        for t in old:
            delete_path(self.spark, f"{self.root}/term={t}")

    def compact(self) -> None:
        """One net log in place of the files of the queries of complete steps."""
        self._replace("compact", lambda df: df.groupBy(*[c for c in df.columns if c != W]).agg(F.sum(W).alias(W)).where(F.col(W) != 0).select(*df.columns))

    def vacuum(self, before: int) -> None:
        """Forget rows of commits up to `before`. Windows that begin earlier, and so rewinds to there, are refused from then on; a view that has
        not got to `before` would be lost, so that is refused too."""
        for reader in self.control.get(f"{self.name}.readers").get("names", []):
            if (at := self.control.get(reader).get("mat", before)) < before:
                raise ValueError(f"{reader} stands at {at} and still needs rows up to {before}")
        self._replace("vacuum", lambda df: df.where(F.col(SEQ) > before), vacuumed=max(before, self.vacuumed))


class UnionDelta:
    """The deltas of views of one shape as the delta of their bag union, complete up to the least of their marks."""

    def __init__(self, name: str, parts: list[ViewDelta]):
        self.name, self.parts, self.control = f"{name}_delta", parts, parts[0].control

    def hwm(self) -> int:
        return min(p.hwm() for p in self.parts)

    @property
    def vacuumed(self) -> int:
        return max(p.vacuumed for p in self.parts)

    def refresh(self) -> None:
        for p in self.parts:
            p.refresh()

    def schema(self) -> T.StructType:
        return self.parts[0].schema()

    def state(self, t: int) -> DataFrame:
        return plus(*[p.state(t) for p in self.parts])

    def window(self, a: int, b: int) -> DataFrame:
        return plus(*[p.window(a, b) for p in self.parts])

    def vacuum(self, before: int) -> None:
        for reader in self.control.get(f"{self.name}.readers").get("names", []):
            if self.control.get(reader).get("mat", before) < before:
                raise ValueError(f"{reader} still needs rows up to {before}")
        for p in self.parts:
            p.vacuum(before)

    def estimate(self, t: int) -> int:
        return sum(p.view.logs[i].rows_in(-1, t) for p in self.parts for i in range(p.view.n))


class Applied:
    """A table that follows a view delta, at any commit between what is kept and the high-water mark. Rows have keys and additive measures.

    It lies in hash buckets of the keys, as many as its first size asks for. An advance writes the merged slice of the delta once, as a patch: a few changes
    cost a few rows, whatever the table's size. Reading adds patches to the buckets that they touch. When patches come to a
    fifth of the table, or are more than eight, the buckets that they touch are written anew. A version is checked before it is
    published, by one document: readers see the old one or the new one. Folders that nobody has referred to for one fold are deleted.
    """

    def __init__(self, spark: SparkSession, delta, root: str, control: ControlStore, name: str, buckets: int | None = None, bucket_rows: int = 1 << 20, fold_share: float = 0.2, fold_patches: int = 8):  # noqa: ANN001
        self.spark, self.delta, self.root, self.control, self.name = spark, delta, root.rstrip("/"), control, name
        self.buckets, self.bucket_rows, self.fold_share, self.fold_patches = buckets, bucket_rows, fold_share, fold_patches
        self.costs: list[tuple] = []

    # what a row is

    def keys(self) -> list[str]:
        raise NotImplementedError

    def measures(self) -> list[str]:
        """The first is the number of copies, which can't be negative."""
        raise NotImplementedError

    def changes_of(self, delta: DataFrame) -> DataFrame:
        """A part of the view delta (or the view's state) as keys and measures to add, one row for each key."""
        raise NotImplementedError

    def merged(self, df: DataFrame) -> DataFrame:
        count, *_ = self.measures()
        return df.groupBy(*self.keys()).agg(*[F.sum(m).alias(m) for m in self.measures()]).where(F.col(count) != 0)

    # versions

    @property
    def mat(self) -> int:
        return self.control.get(self.name)["mat"]

    def _placed(self, df: DataFrame, buckets: int) -> DataFrame:
        return df.select(*self.keys(), *self.measures(), F.pmod(F.xxhash64(*self.keys()), F.lit(buckets)).cast("int").alias("kb"))

    def _schema(self) -> T.StructType:
        fields = self.changes_of(self.spark.createDataFrame([], self.delta.schema())).schema
        return T.StructType([*[T.StructField(c, fields[c].dataType) for c in (*self.keys(), *self.measures())], T.StructField("kb", T.IntegerType())])

    def materialize(self, t0: int) -> None:
        """The state at t0, as the first version."""
        if self.buckets is None:
            view = getattr(self.delta, "view", None)
            rows = self.delta.estimate(t0) if view is None else max(log.rows_in(-1, t0) for log in view.logs)
            self.buckets = min(1 << 16, max(16, -(-rows // self.bucket_rows)))
        folder = f"version={t0}-{uuid.uuid4().hex[:8]}"
        self._placed(self.changes_of(self.delta.state(t0)), self.buckets).hint("rebalance", "kb").write.partitionBy("kb").parquet(f"{self.root}/{folder}")
        found = self._counts(folder)
        self.control.update(f"{self.delta.name}.readers", names=sorted({*self.control.get(f"{self.delta.name}.readers").get("names", []), self.name}))
        self.control.update(self.name, mat=t0, buckets=self.buckets, links={str(b): folder for b in found}, patches=[], rows=sum(found.values()), garbage=[])

    def _counts(self, folder: str) -> dict[int, int]:
        rows = self.spark.read.schema(self._schema()).parquet(f"{self.root}/{folder}").groupBy("kb").count().collect()
        return {r["kb"]: r["count"] for r in rows}

    def _base(self, doc: dict, only: set[int] | None) -> list[DataFrame]:
        """Frames of the buckets as they were last written, a frame for each folder."""
        out = []
        for folder in sorted(set(doc["links"].values())):
            mine = [int(b) for b, f in doc["links"].items() if f == folder and (only is None or int(b) in only)]
            if mine:
                df = self.spark.read.schema(self._schema()).parquet(f"{self.root}/{folder}")
                out.append(df if only is None and len(mine) == len(doc["links"]) else df.where(F.col("kb").isin(mine)))
        return out

    def _patches(self, doc: dict) -> list[DataFrame]:
        return [self.spark.read.schema(self._schema()).parquet(f"{self.root}/{p['folder']}") for p in doc["patches"]]

    def _current(self, doc: dict, only: set[int] | None = None) -> DataFrame:
        """Rows as of the document; buckets that patches touch are merged."""
        touched = {b for p in doc["patches"] for b in p["buckets"]}
        some = touched if only is None else touched & only
        empty = self.spark.createDataFrame([], self._schema())
        out = [empty]
        if some:
            out.append(self.merged(plus(empty, *self._base(doc, some), *[p.where(F.col("kb").isin(sorted(some))) for p in self._patches(doc)]).drop("kb")).transform(lambda df: self._placed(df, doc["buckets"])))
        rest = {int(b) for b in doc["links"]} - touched
        rest = rest if only is None else rest & only
        if rest:
            out += self._base(doc, rest)
        return plus(*out) if len(out) > 1 else empty

    def read(self) -> DataFrame:
        """Keys and measures, as they are at `mat`."""
        return self._current(self.control.get(self.name)).drop("kb")

    # moves

    def advance_to(self, target: int, hwm: int | None = None) -> None:
        """Forward to a commit up to the high-water mark; rows after that are partial."""
        doc = self.control.get(self.name)
        hwm = self.delta.hwm() if hwm is None else hwm
        if target > hwm:
            raise ValueError(f"commit {target} is beyond the high-water mark {hwm}: rows after it are partial")
        if target < doc["mat"]:
            raise ValueError("to go back, use rewind_to")
        if not self.control.paused(self.name, "apply"):
            self.delta.refresh()
            self._apply(self.delta.window(doc["mat"], target), target)

    def advance_to_time(self, commits, ts, hwm: int | None = None) -> None:  # noqa: ANN001
        """Forward to the last commit at or before a time."""
        self.advance_to(commits.seq_at(ts), hwm)

    def rewind_to(self, target: int) -> None:
        """Back to an earlier commit, if its delta is kept."""
        mat = self.mat
        if target > mat:
            raise ValueError(f"the view stands at {mat}: to go forward, use advance_to")
        if not self.control.paused(self.name, "apply"):
            self.delta.refresh()
            self._apply(negate(self.delta.window(target, mat)), target)

    def _apply(self, changes: DataFrame, target: int) -> None:
        doc, version = self.control.load(self.name)
        began = time.perf_counter()
        folder = f"patch={target}-{uuid.uuid4().hex[:8]}"
        self._placed(self.changes_of(changes), doc["buckets"]).sortWithinPartitions("kb").write.parquet(f"{self.root}/{folder}")
        found = self._counts(folder)
        if not found:
            delete_path(self.spark, f"{self.root}/{folder}")
            self.control.put(self.name, doc | {"mat": target}, version)
            self._cost(doc["mat"], target, 0, 0, 0, 0, began)
            return
        wrong = self._negative(doc, folder)
        if wrong:
            delete_path(self.spark, f"{self.root}/{folder}")
            raise RuntimeError(f"{wrong} rows would have negative copies: the view delta is wrong; nothing was published")
        new = doc | {"mat": target, "patches": [*doc["patches"], {"folder": folder, "buckets": sorted(found), "rows": sum(found.values())}]}
        rewritten, rows = 0, 0
        if len(new["patches"]) > self.fold_patches or sum(p["rows"] for p in new["patches"]) > self.fold_share * max(1, doc["rows"]):
            new, rewritten, rows = self._folded(new)
        self.control.put(self.name, new, version)
        for old in doc["garbage"] if rewritten else []:
            delete_path(self.spark, f"{self.root}/{old}")
        self._cost(doc["mat"], target, sum(found.values()), len(found), rewritten, rows, began)

    def _negative(self, doc: dict, folder: str) -> int:
        """Keys that would have fewer than no copies. Only keys that lose copies are looked at, in their buckets."""
        count = self.measures()[0]
        patch = self.spark.read.schema(self._schema()).parquet(f"{self.root}/{folder}").withColumn("__h", F.xxhash64(*self.keys()))
        losing = patch.where(F.col(count) < 0)
        buckets = {r["kb"] for r in losing.select("kb").distinct().collect()}
        if not buckets:
            return 0
        before = plus(self.spark.createDataFrame([], self._schema()), *self._base(doc, buckets), *[p.where(F.col("kb").isin(sorted(buckets))) for p in self._patches(doc)])
        same = before.withColumn("__h", F.xxhash64(*self.keys())).join(losing.select("__h").distinct(), "__h", "left_semi")
        return self.merged(plus(same.select(patch.columns), losing).drop("kb", "__h")).where(F.col(count) < 0).count()

    def _folded(self, doc: dict) -> tuple[dict, int, int]:
        """The document with the touched buckets written anew and no patches."""
        touched = {b for p in doc["patches"] for b in p["buckets"]}
        folder = f"version={doc['mat']}-{uuid.uuid4().hex[:8]}"
        self._current(doc, touched).hint("rebalance", "kb").write.partitionBy("kb").parquet(f"{self.root}/{folder}")
        found = self._counts(folder)
        links = {b: f for b, f in doc["links"].items() if int(b) not in touched} | {str(b): folder for b in found}
        unused = ({*doc["links"].values()} | {p["folder"] for p in doc["patches"]}) - {*links.values()}
        rows = doc["rows"] + sum(p["rows"] for p in doc["patches"])  # an estimate: patches may also remove rows
        return doc | {"links": links, "patches": [], "rows": rows if len(touched) < len(doc["links"]) else sum(found.values()), "garbage": sorted(unused)}, len(touched), sum(found.values())

    def _cost(self, *row) -> None:  # noqa: ANN002
        *numbers, began = row
        self.costs.append((self.name, *numbers, (time.perf_counter() - began) * 1000))

    def cost_rows(self) -> DataFrame:
        """What each apply cost (C6): changes applied, buckets that they touch, buckets and rows written anew, time."""
        return self.spark.createDataFrame(self.costs, "view string, from_seq long, to_seq long, slice_rows long, touched_buckets long, rewritten_buckets long, rewritten_rows long, wall_ms double")


class ViewApplier(Applied):
    """A view's bag of rows: the payload and `__w` copies."""

    def __init__(self, spark: SparkSession, delta, root: str, control: ControlStore, **options):  # noqa: ANN001, ANN003
        super().__init__(spark, delta, root, control, delta.name.removesuffix("_delta") + "_view", **options)
        self._keys = [f.name for f in delta.schema().fields if f.name not in (W, SEQ)]

    def keys(self) -> list[str]:
        return self._keys

    def measures(self) -> list[str]:
        return [W]

    def changes_of(self, delta: DataFrame) -> DataFrame:
        return net_effect(delta.select(*payload(delta), W, SEQ)).drop(SEQ)


class AggApplier(Applied):
    """Groups of a view (plans of AggView: counts and sums) kept by its delta."""

    def __init__(self, spark: SparkSession, agg, delta, root: str, control: ControlStore, **options):  # noqa: ANN001, ANN003
        super().__init__(spark, delta, root, control, delta.name.removesuffix("_delta") + "_groups", **options)
        self.agg = agg

    def keys(self) -> list[str]:
        return self.agg.group_keys()

    def measures(self) -> list[str]:
        return ["n", *self.agg.sums]

    def changes_of(self, delta: DataFrame) -> DataFrame:
        return self.agg.summary_delta(delta)


class MinMaxApplier:
    """Least and greatest value of each group of an applied view. Groups that only gain rows merge; groups that lose some are computed anew from the
    view at the new commit. It moves the view along; a crash between the two is made good by the next call."""

    def __init__(self, view: ViewApplier, keys: list[str], value: str, root: str):
        self.view, self.keys, self.value, self.root = view, keys, value, root.rstrip("/")
        self.control, self.name = view.control, f"{view.name}.{value}"

    @property
    def mat(self) -> int:
        return self.control.get(self.name)["mat"]

    def _publish(self, df: DataFrame, mat: int, doc: dict, version: int) -> None:
        folder = f"version={mat}-{uuid.uuid4().hex[:8]}"
        df.write.parquet(f"{self.root}/{folder}")
        self.control.put(self.name, {"mat": mat, "folder": folder, "before": doc.get("folder")}, version)
        if doc.get("before"):
            delete_path(self.view.spark, f"{self.root}/{doc['before']}")

    def materialize(self) -> None:
        """From the view as it is."""
        state = self.view.read().groupBy(*self.keys).agg(F.min(self.value).alias("low"), F.max(self.value).alias("high"))
        self._publish(state, self.view.mat, *self.control.load(self.name))

    def read(self) -> DataFrame:
        """(keys, low, high) at `mat`."""
        return self.view.spark.read.parquet(f"{self.root}/{self.control.get(self.name)['folder']}")

    def advance_to(self, target: int) -> None:
        doc, version = self.control.load(self.name)
        if target < doc["mat"]:
            raise ValueError("extremes only go forward")
        if self.view.mat != target:
            self.view.advance_to(target)
        if self.view.mat == target:  # else apply is suspended
            self._publish(minmax_merge(self.read(), self.keys, self.value, net_effect(self.view.delta.window(doc["mat"], target)), self.view.read()), target, doc, version)
