"""Line deduplication over batches with levelled, sorted runs of line hashes.

The corpus comes in batches. A batch's lines are reduced to the first place of every hash, this is
merge-anti-joined with the runs so far, and what is left is new: it becomes a run of level 0. When a
level has `fanout` runs they are merged into one run of the next level, so there are never more than
(fanout - 1) * log(batches) runs to look into and a hash is rewritten once per level.

A run is a table in the shared folder, bucketed and sorted by hash, one file a bucket. Looking into it neither shuffles nor
sorts it, and merging runs is a merge join of buckets, as no two runs have a hash in common. Runs in a folder of one's own stay
there, with a manifest of the levels, and the next batch, in whatever process, goes on from them.

What a batch adds is also exactly what it keeps (document, line), so no line ever has to meet all its copies in one task.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.control import ControlStore
from .common import documents, drop_shared, shared_folder, write_shared

BATCHES = 4
FANOUT = 2
_ORDERED = "spark.sql.legacy.bucketedTableScan.outputOrdering"


@contextmanager
def ordered_buckets(spark: SparkSession) -> Iterator[None]:
    """Scans of sorted buckets keep their order, which is so where a bucket is one file."""
    before = spark.conf.get(_ORDERED)
    spark.conf.set(_ORDERED, "true")
    try:
        yield
    finally:
        spark.conf.set(_ORDERED, before)


class LineRuns:
    """The runs, by level. `keep_new` is one batch's turn. With a root, an earlier process's runs are there again."""

    def __init__(self, spark: SparkSession, fanout: int = FANOUT, buckets: int | None = None, root: str | None = None):
        self.spark, self.root, self.fanout = spark, (root or shared_folder(spark)).rstrip("/"), fanout
        self.control = ControlStore(spark, f"{self.root}/manifest") if root else None
        known = self.control.get("runs") if self.control else {}
        self.buckets = known.get("buckets") or buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.levels: list[list[str]] = known.get("levels", [])
        self.retired: list[str] = []

    def table(self, run: str) -> DataFrame:
        """A run's rows. The session's catalog has its table until `close`."""
        self.spark.sql(f"CREATE TABLE IF NOT EXISTS {self._name(run)} (hash BIGINT, doc_id BIGINT, line_no INT) USING parquet CLUSTERED BY (hash) SORTED BY (hash) INTO {self.buckets} BUCKETS LOCATION '{self.root}/{run}'")
        return self.spark.table(self._name(run))

    def _name(self, run: str) -> str:
        return f"line_run_{hashlib.sha256(f'{self.root}/{run}'.encode()).hexdigest()[:24]}"

    def _write(self, rows: DataFrame) -> str:
        run = f"run-{uuid.uuid4().hex[:16]}"
        with ordered_buckets(self.spark):
            rows.write.bucketBy(self.buckets, "hash").sortBy("hash").option("path", f"{self.root}/{run}").saveAsTable(self._name(run))
        return run

    def _merged(self, runs: list[str]) -> DataFrame:
        """Runs that share no hash as one, in their order: an outer merge join, bucket by bucket."""

        def pair(a: DataFrame, b: DataFrame) -> DataFrame:
            b = b.withColumnsRenamed({c: f"{c}_b" for c in b.columns}).hint("merge")
            return a.join(b, F.col("hash") == F.col("hash_b"), "full_outer").select(*[F.coalesce(c, f"{c}_b").alias(c) for c in a.columns])

        return reduce(pair, [self.table(r) for r in runs])

    def _add(self, run: str) -> None:
        level = 0
        while True:
            if level == len(self.levels):
                self.levels.append([])
            runs = self.levels[level]
            runs.append(run)
            if len(runs) < self.fanout:
                return
            run = self._write(self._merged(runs))
            self.retired += runs
            runs.clear()
            level += 1

    def keep_new(self, lines: DataFrame) -> DataFrame:
        """lines: (hash, doc_id, line_no) of one batch; hashes that no run has are added with their first place. They are returned, and can be
        read until `close`."""
        fresh = lines.groupBy("hash").agg(F.min(F.struct("doc_id", "line_no")).alias("at")).select("hash", "at.doc_id", "at.line_no")
        for runs in self.levels:
            for run in runs:
                fresh = fresh.hint("merge").join(self.table(run).select("hash"), "hash", "left_anti")
        run = self._write(fresh.repartition(self.buckets, "hash"))
        added = self.table(run)
        self._add(run)
        return added

    def all(self) -> DataFrame:
        return reduce(DataFrame.unionByName, [self.table(r) for level in self.levels for r in level])

    def close(self) -> None:
        """Publish the levels, if they are to stay, and remove what is not needed any more, in files and in the catalog."""
        live = [r for level in self.levels for r in level]
        if self.control:
            self.control.update("runs", levels=self.levels, buckets=self.buckets)
        for run in [*self.retired, *live]:
            self.spark.sql(f"DROP TABLE IF EXISTS {self._name(run)}")
        drop_shared(self.spark, *[f"{self.root}/{r}" for r in self.retired])
        self.retired = []
        if not self.control:
            drop_shared(self.spark, self.root)
            self.levels = []


def dedup_lines(docs: DataFrame, batches: int = BATCHES, fanout: int = FANOUT, id_col: str = "doc_id", text_col: str = "text", runs_root: str | None = None) -> DataFrame:
    """All columns of docs; of every line (less the spaces around it) only the first in the corpus, by
    (document id, line number), stays in text_col.

    runs_root: a folder of runs that earlier calls left and that this one adds to: lines of earlier calls' documents are repeats, too.
    Lines that are empty or of spaces only are layout and stay. Documents with a null id or text come back as they
    are and take no part; an empty text stays empty; a text whose lines are all repeats becomes ''. Rows that repeat
    an id are one document: a line number that is kept in one is kept in all. An empty table gives an empty result.
    """
    spark = docs.sparkSession
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id IS NOT NULL AND text IS NOT NULL")
    cuts = [c for c in (own.select(F.percentile_approx("doc_id", [i / batches for i in range(1, batches)], 1000)).first()[0] or []) if c is not None] if batches > 1 else []
    batch = sum(((F.col("doc_id") > c).cast("int") for c in sorted(set(cuts))), F.lit(0))
    lines = own.select("doc_id", batch.alias("batch"), F.posexplode(F.split("text", "\n")).alias("line_no", "line")).select("doc_id", "batch", "line_no", F.trim("line").alias("line"))
    path = shared_folder(spark)
    lines.select("batch", "doc_id", "line_no", F.when(F.col("line") != "", F.xxhash64("line")).alias("hash")).write.partitionBy("batch").parquet(path)
    table = spark.read.schema("doc_id long, line_no int, hash long, batch int").parquet(path)
    runs = LineRuns(spark, fanout, root=runs_root)
    new = [runs.keep_new(table.where(F.col("batch") == b).where("hash IS NOT NULL").select("hash", "doc_id", "line_no")) for b in range(len(set(cuts)) + 1)]
    blank = table.where("hash IS NULL").select("doc_id", "line_no")
    kept_lines = reduce(DataFrame.unionByName, [n.select("doc_id", "line_no") for n in new]).unionByName(blank)
    keep, _ = write_shared(kept_lines.groupBy("doc_id").agg(F.array_sort(F.collect_set("line_no")).alias("keep")))
    runs.close()
    drop_shared(spark, path)
    # the lines travel instead of the text, so that they are split once and each kept line is one lookup
    others = [c for c in docs.columns if c != text_col]
    left = docs.select(F.struct(*others).alias("row") if others else F.struct(F.lit(0)).alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.split(F.col(text_col).cast("string"), "\n").alias("parts"))
    kept = F.array_join(F.transform(F.filter("keep", lambda i: i < F.size("parts")), lambda i: F.get("parts", i)), "\n")
    new_text = F.when(F.col("doc_id").isNull() | F.col("parts").isNull(), F.array_join("parts", "\n")).otherwise(F.coalesce(kept, F.lit("")))
    joined = left.join(keep.hint("shuffle_hash"), "doc_id", "left")
    return joined.select(*[(new_text.cast(docs.schema[c].dataType) if c == text_col else F.col("row")[c]).alias(c) for c in docs.columns])


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(documents(spark, sf_dir).select("doc_id", "text"))


OP7_SQL = r"""
WITH docs AS (SELECT doc_id, text, string_split(text, chr(10)) AS parts FROM documents WHERE doc_id IS NOT NULL AND text IS NOT NULL),
lines AS (SELECT doc_id, unnest(parts) AS line, unnest(range(len(parts))) AS line_no FROM docs),
placed AS (SELECT doc_id, line_no, line, row_number() OVER (PARTITION BY trim(line, ' ') ORDER BY doc_id, line_no) AS turn FROM lines),
kept AS (SELECT doc_id, string_agg(line, chr(10) ORDER BY line_no) AS text FROM placed WHERE turn = 1 OR trim(line, ' ') = '' GROUP BY doc_id)
SELECT d.doc_id, CASE WHEN d.text IS NULL OR d.doc_id IS NULL THEN d.text ELSE coalesce(k.text, '') END AS text
FROM documents d LEFT JOIN kept k ON d.doc_id = k.doc_id
"""
