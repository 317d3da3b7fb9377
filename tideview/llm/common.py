"""Shared pieces of the text operators: flat token hashing, the shared folder, small helpers.

A *token* is a maximal run of UTF-8 bytes above 0x20; every other byte separates.
Tokens are hashed without leaving numpy: the bytes of a slice lie in one flat array,
a prefix sum of ``byte * R**i`` (mod 2**64, R odd and so invertible) gives every
token's polynomial hash as one difference, which a 64-bit mixer then spreads.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..shared import shared_folder

U = np.uint64
_R = 0x9E3779B97F4A7C15 | 1
_R_INV = pow(_R, -1, 1 << 64)
#: Bytes of text that are worked on at once in a Python worker.
SLICE_BYTES = 4 << 20
#: Bytes whose prefix sums are made at once.
_CACHED = 1 << 14
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) mod 2**64; kept, and doubled when it is too short."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = 1 << max(12, (n - 1).bit_length())
        out = np.ones(size, U)
        filled = 1
        while filled < size:
            step = U(pow(base, filled, 1 << 64))
            np.multiply(out[:filled], step, out=out[filled : 2 * filled])
            filled *= 2
        _powers[base] = have = out
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on uint64: close values come out far apart."""
    x = x ^ (x >> U(30))
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def text_column(batch: pa.RecordBatch, name: str) -> pa.Array:
    col = batch.column(name)
    return col if pa.types.is_large_string(col.type) else col.cast(pa.large_string())


def slices(col: pa.Array, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most `most` bytes (a longer text is a range of its own) and 2**20 rows."""
    offsets = np.frombuffer(col.buffers()[1], np.int64, len(col) + 1, col.offset * 8) if len(col) else np.zeros(1, np.int64)
    at = 0
    while at < len(col):
        to = min(max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1), at + (1 << 20), len(col))
        yield at, to
        at = to


def flat_bytes(col: pa.Array, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    """The rows' bytes in one array, and the offsets of the rows in it. Null rows are empty."""
    offsets = np.frombuffer(col.buffers()[1], np.int64, len(col) + 1, col.offset * 8)[lo : hi + 1]
    data = col.buffers()[2]
    if data is None or offsets[-1] == offsets[0]:
        return np.zeros(0, np.uint8), np.zeros(hi - lo + 1, np.int64)
    return np.frombuffer(data, np.uint8, int(offsets[-1] - offsets[0]), int(offsets[0])), offsets - offsets[0]


def token_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Begin and end of each token in the flat bytes, and the index of the first token of each row (rows + 1 long)."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    solid = data > 32
    begins = solid.copy()
    begins[1:] &= ~solid[:-1]
    ends = solid.copy()
    ends[:-1] &= ~solid[1:]
    inner = offsets[1:-1]
    inner = inner[(inner > 0) & (inner < len(data))]
    begins[inner] = solid[inner]  # a row's first byte begins a token, whatever the row before ends with
    ends[inner - 1] = solid[inner - 1]
    first = np.flatnonzero(begins)
    last = np.flatnonzero(ends) + 1
    return first, last, np.searchsorted(first, offsets)


def hash_runs(data: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each byte run [first, last)."""
    if not len(first):
        return np.zeros(0, U)
    sums, p = np.zeros(len(data) + 1, U), powers(_R, len(data))
    for at in range(0, len(data), _CACHED):  # blocks that stay in the cache
        to = min(at + _CACHED, len(data))
        own = data[at:to].astype(U)
        own += U(1)
        own *= p[at:to]
        own[:1] += sums[at : at + 1]
        np.cumsum(own, out=sums[at + 1 : to + 1])
    h = sums[last] - sums[first]
    h *= powers(_R_INV, len(data))[first]
    return mix(h)


def token_hashes(col: pa.Array, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each token of the rows, and the index of each row's first token (rows + 1 long)."""
    data, offsets = flat_bytes(col, lo, hi)
    first, last, rows = token_bounds(data, offsets)
    return hash_runs(data, first, last), rows


def write_shared(df: DataFrame, **options: str) -> tuple[DataFrame, str]:
    """Write the frame in the shared folder and read it again; the written table has no lineage."""
    spark = df.sparkSession
    path = shared_folder(spark)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def drop_shared(spark: SparkSession, *paths: str) -> None:
    jvm = spark.sparkContext._jvm
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    for path in paths:
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(conf).delete(p, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def fresh(df: DataFrame, name: str) -> str:
    """A column name that the frame does not have."""
    while name in df.columns:
        name += "_"
    return name
