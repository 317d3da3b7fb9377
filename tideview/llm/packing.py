"""Harmonic packing of documents into sequences of a fixed capacity.

A piece of n tokens, capacity/(k+1) < n <= capacity/k, has class k, and k pieces of class k always
fit in one bin. So a bin needs no search: the i-th piece of a class goes to bin i // k, and a full bin
of class k is filled to k/(k+1) at least. Documents longer than the capacity are cut into full pieces
(class 1) and a rest.

Workers do not talk: a shard of `shard_rows` consecutive documents numbers its own pieces, which is a window over (shard, class) of
a bounded number of rows. Consecutive is by the order of ids, whatever the ids are: the lengths (a few numbers a
document, never text) are sorted in ranges, a row's place is its place in the range and the rows of the ranges before it.
Shards grow in number with the corpus, not in size; each leaves at most one part-filled bin a class.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, write_shared

CAPACITY = 2048
SHARD_ROWS = 1 << 16
WORD = r"[^\x00-\x20]+"


def word_count(text: str | Column) -> Column:
    return F.size(F.regexp_extract_all(text, F.lit(WORD), F.lit(0))).cast("long")


def sharded(docs: DataFrame, lengths: Column, id_col: str, shard_rows: int) -> DataFrame:
    """(doc_id, n, shard) of every document with a token."""
    sized, _ = write_shared(docs.select(F.col(id_col).cast("long").alias("doc_id"), lengths.cast("long").alias("n")).where("n > 0"))
    # the ranges' numbers are written too, so that they stay what they are if a task runs again
    ranges, _ = write_shared(sized.repartitionByRange("doc_id", "n").withColumn("part", F.spark_partition_id()))
    rows = ranges.groupBy("part").agg(F.count("*").alias("rows"))
    before = rows.select("part", (F.sum("rows").over(Window.orderBy("part")) - F.col("rows")).alias("before"))
    place = F.row_number().over(Window.partitionBy("part").orderBy("doc_id", "n"))
    return ranges.join(before, "part").select("doc_id", "n", F.floor((F.col("before") + place - 1) / shard_rows).cast("long").alias("shard"))


def pieces(own: DataFrame, capacity: int) -> DataFrame:
    cut = own.select("*", F.explode(F.sequence(F.lit(0), F.floor((F.col("n") - 1) / capacity).cast("long"))).alias("piece"))
    return cut.select("doc_id", "shard", "piece", (F.col("piece") * capacity).alias("begin_token"), F.least(F.lit(capacity), F.col("n") - F.col("piece") * capacity).cast("long").alias("n_tokens"))


def harmonic_pack(docs: DataFrame, capacity: int = CAPACITY, shard_rows: int = SHARD_ROWS, lengths: Column | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, piece, begin_token, n_tokens, bin_class, shard, bin_no) of every piece; a bin is (shard, bin_class, bin_no).

    lengths: a column with each document's tokens; by default its words (runs of bytes above 0x20).
    A null or empty text has no piece and no place. Rows that repeat an id are packed each; rows without an id come first. An empty
    table gives an empty result; other columns are not looked at.
    """
    own = sharded(docs, word_count(F.col(text_col).cast("string")) if lengths is None else lengths, id_col, shard_rows)
    p = pieces(own, capacity).select("doc_id", "piece", "begin_token", "n_tokens", F.floor(F.lit(capacity) / F.col("n_tokens")).cast("long").alias("bin_class"), "shard")
    turn = F.row_number().over(Window.partitionBy("shard", "bin_class").orderBy("doc_id", "piece", "n_tokens"))
    return p.select("*", F.floor((turn - 1) / F.col("bin_class")).cast("long").alias("bin_no"))


def bins(packed: DataFrame) -> DataFrame:
    """One row a bin: its pieces in order, and its tokens."""
    piece = F.struct("doc_id", "piece", "begin_token", "n_tokens")
    return packed.groupBy("shard", "bin_class", "bin_no").agg(F.array_sort(F.collect_list(piece)).alias("pieces"), F.sum("n_tokens").alias("tokens"))


def fill(packed: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """By class: bins, pieces, tokens, and the share of the bins' capacity that tokens fill."""
    b = packed.groupBy("shard", "bin_class", "bin_no").agg(F.sum("n_tokens").alias("tokens"), F.count("*").alias("pieces"))
    return b.groupBy("bin_class").agg(F.count("*").alias("bins"), F.sum("pieces").alias("pieces"), F.sum("tokens").alias("tokens"), (F.sum("tokens") / (F.count("*") * capacity)).alias("fill"))


def op1_harmonic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return harmonic_pack(documents(spark, sf_dir))


def packing_sql(docs: str = "documents", capacity: int = CAPACITY, shard_rows: int = SHARD_ROWS) -> str:
    return rf"""
WITH sized AS (SELECT doc_id, CAST(len(regexp_extract_all(text, '[^\x00-\x20]+')) AS BIGINT) AS n FROM {docs}),
placed AS (SELECT *, (row_number() OVER (ORDER BY doc_id NULLS FIRST, n) - 1) // {shard_rows} AS shard FROM sized WHERE n > 0),
cut AS (SELECT *, unnest(range(0, CAST((n - 1) // {capacity} + 1 AS BIGINT))) AS piece FROM placed),
sizes AS (SELECT doc_id, piece, piece * {capacity} AS begin_token, least({capacity}, n - piece * {capacity}) AS n_tokens, shard FROM cut),
classed AS (SELECT *, {capacity} // n_tokens AS bin_class FROM sizes)
SELECT *, (row_number() OVER (PARTITION BY shard, bin_class ORDER BY doc_id NULLS FIRST, piece, n_tokens) - 1) // bin_class AS bin_no FROM classed
"""
