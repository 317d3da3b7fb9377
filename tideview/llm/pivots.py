"""Near-duplicate embeddings by a pivot-permutation index.

Some vectors of the corpus serve as pivots. A vector is described by its nearest pivots and is entered in the inverted
list of each of them, with its description and itself. Vectors that meet in a list are candidates; their cosines are
products of blocks. A pair is reported by the list of its smallest shared pivot only. The number of pivots grows with the
root of the number of vectors, so lists stay short, and the number of nearest pivots with the fourth root of the number of
pivots: two vectors at the threshold agree less on their nearest pivots the more pivots there are, above all in a dense
region, where all pivots are about as near. Pivots that are near duplicates of each other count as one. No list is capped, a long
one is worked through in blocks. Vectors of each dimension have pivots and lists of their own.

Pairs grow with the square of a cluster. near_vector_classes gives a row per vector instead: its links are counted and its class
is found list by list, without a row per pair. Vectors within half the threshold's angle of a pivot are its ball. All of a ball
are links of each other, so it is counted as a whole, in its pivot's list, and its pairs are not listed one by one.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import write_shared
from .simhash import components, forest

COSINE = 0.9
_HASHES = 1 << 30
_BLOCK = 2048


def near_count(pivots: int) -> int:
    """Lists that a vector is entered in. In simulations up to 2e7 vectors, of pairs at 0.9 in a hot cluster of inner cosine 0.8 or 0.85 at least 97 % meet."""
    return min(pivots, max(8, math.ceil(3 * pivots**0.25)))


def thinned(pivots: np.ndarray, cosine: float) -> np.ndarray:
    """Unit vectors of which no two are nearer than the threshold, in the given order."""
    kept, m = np.empty_like(pivots), 0
    for p in pivots:
        if not m or (kept[:m] @ p).max() < cosine:
            kept[m] = p
            m += 1
    return kept[:m].copy()


def unit(x: np.ndarray) -> np.ndarray:
    return (x / np.linalg.norm(x.astype(np.float64), axis=1, keepdims=True)).astype(np.float32)


def nearest(x: np.ndarray, pivots: np.ndarray, k: int, cosine: float = COSINE) -> tuple[np.ndarray, np.ndarray]:
    """The numbers of each vector's k nearest pivots, and of the pivot in whose ball it is (-1: none).

    A vector is in one ball at most, as no two pivots are within the threshold.
    """
    near = x @ pivots.T
    first = near.argmax(axis=1)
    inside = near[np.arange(len(x)), first] >= math.sqrt((1 + cosine) / 2) + 1e-4  # more than what rounding can cost a pair
    return np.argpartition(-near, k - 1, axis=1)[:, :k].astype(np.int32), np.where(inside, first, -1).astype(np.int32)


def met_before(pivot: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Which rows of a share a pivot smaller than this one with which rows of b, by their descriptions."""
    smaller = np.intersect1d(a[a < pivot], b[b < pivot])
    held = []
    for described in (a, b):
        rows, _ = known = np.nonzero(np.isin(described, smaller))
        held.append(np.zeros((len(described), len(smaller)), np.float32))
        held[-1][rows, np.searchsorted(smaller, described[known])] = 1
    return held[0] @ held[1].T > 0.5


def near_rows(pivot: int, described: np.ndarray, balls: np.ndarray, vectors: np.ndarray, cosine: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Verified row pairs of one inverted list, sorted by ball, that belong to this pivot. Pairs inside a ball are left out."""
    for at in range(0, len(vectors), _BLOCK):
        for to in range(at, len(vectors), _BLOCK):
            ball, balls_to = balls[at : at + _BLOCK], balls[to : to + _BLOCK]
            if ball[0] >= 0 and ball[0] == balls_to[-1]:
                continue
            near = vectors[at : at + _BLOCK] @ vectors[to : to + _BLOCK].T >= cosine - 1e-4
            if balls_to[-1] >= 0:
                near &= (ball[:, None] != balls_to) | (ball[:, None] < 0)
            if at == to:
                np.fill_diagonal(near, False)
            a, b = np.flatnonzero(near.any(axis=1)), np.flatnonzero(near.any(axis=0))
            near = near[np.ix_(a, b)]
            dense = np.count_nonzero(near) > near.size / 32  # then one product tells what belongs here, else pair by pair
            if dense:
                near &= ~met_before(pivot, described[a + at], described[b + to])
            i, j = np.nonzero(near)
            a, b = a[i] + at, b[j] + to
            later = a < b
            a, b = a[later], b[later]
            for i in range(0, len(a), 1 << 16):
                x, y = a[i : i + (1 << 16)], b[i : i + (1 << 16)]
                good = np.einsum("ij,ij->i", vectors[x], vectors[y]) >= cosine
                x, y = x[good], y[good]
                if not dense:
                    common = (described[x][:, :, None] == described[y][:, None, :]).any(axis=2)
                    mine = np.where(common, described[x], np.iinfo(np.int32).max).min(axis=1) == pivot
                    x, y = x[mine], y[mine]
                yield x, y


def list_pairs(pivot: int, ids: np.ndarray, described: np.ndarray, vectors: np.ndarray, cosine: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Verified id pairs (lower first) of one inverted list that belong to this pivot."""
    for x, y in near_rows(pivot, described, np.full(len(ids), -1, np.int32), vectors, cosine):
        x, y = ids[x], ids[y]
        other = x != y
        yield np.minimum(x, y)[other], np.maximum(x, y)[other]


def list_links(pivot: int, ids: np.ndarray, described: np.ndarray, balls: np.ndarray, vectors: np.ndarray, cosine: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The ids that have links in one inverted list, how many of them belong to this pivot, and the least id that these connect each to."""
    order = np.argsort(balls, kind="stable")
    nodes, node = np.unique(ids[order], return_inverse=True)
    links, parent = np.zeros(len(nodes), np.int64), np.arange(len(nodes))
    inside = node[balls[order] == pivot]
    if len(inside):
        own = np.bincount(inside, minlength=len(nodes))
        links += own * (len(inside) - own)  # of each of an id's vectors to those of other ids
        parent[inside] = inside.min()
    for x, y in near_rows(pivot, described[order], balls[order], vectors[order], cosine):
        x, y = node[x], node[y]
        other = x != y
        np.add.at(links, x[other], 1)
        np.add.at(links, y[other], 1)
        forest(parent, x, y)
    while (parent != parent[parent]).any():
        parent = parent[parent]
    linked = links > 0
    return nodes[linked], links[linked], nodes[parent[linked]]


def choose_pivots(own: DataFrame, cosine: float) -> dict[int, np.ndarray]:
    """The pivots of each dimension that has two rows or more."""
    own = own.select(F.size("v").alias("dim"), "vec_id", "v", F.xxhash64("vec_id", "v").alias("h"))
    sizes = own.groupBy("dim").agg(F.count("*").alias("n"), F.min_by("v", "h").alias("first")).where("n > 1").select("dim", "first", F.greatest(F.lit(32), 2 * F.floor(F.sqrt("n"))).alias("wanted"), "n")
    first = sizes.collect()
    # twice as many as wanted by their hashes, then the first of these
    some = own.join(F.broadcast(sizes.drop("first")), "dim").where(F.pmod("h", F.lit(_HASHES)) < (2 * F.col("wanted") + 64) / F.col("n") * _HASHES)
    ranked = some.withColumn("rank", F.row_number().over(Window.partitionBy("dim").orderBy("h", "vec_id", "v"))).where("rank <= wanted")
    found = {r["dim"]: [r["first"]] for r in first}
    for r in ranked.orderBy("dim", "rank").select("dim", "v").collect():
        found[r["dim"]].append(r["v"])
    return {dim: thinned(unit(np.array(v, np.float32)), cosine) for dim, v in found.items()}


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(vec_id, v) of the rows that can be in a pair."""
    own = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<float>").alias("v"))
    return own.where("vec_id IS NOT NULL AND size(v) > 0 AND forall(v, x -> x IS NOT NULL AND NOT isnan(x) AND abs(x) < 1e30D) AND exists(v, x -> x <> 0)")


def inverted_lists(own: DataFrame, pivots: dict[int, np.ndarray], cosine: float) -> DataFrame:
    """An entry for each vector and each of its nearest pivots."""
    table = own.sparkSession.sparkContext.broadcast(pivots)

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            every = batch.column("v")
            dims = pc.list_value_length(every).to_numpy(zero_copy_only=False)
            for dim in np.unique(dims).tolist():
                if dim not in table.value:
                    continue
                rows = np.flatnonzero(dims == dim)
                mine = table.value[dim]
                k = near_count(len(mine))
                for at in range(0, len(rows), _BLOCK):
                    part = pa.array(rows[at : at + _BLOCK])
                    x = unit(every.take(part).flatten().to_numpy(zero_copy_only=False).reshape(-1, dim))
                    top, balls = nearest(x, mine, k, cosine)
                    each = pa.array(np.repeat(np.arange(len(x)), k))
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(each), dim, np.int32)), pa.array(top.ravel()), batch.column("vec_id").take(part).take(each), pa.array([t.tobytes() for t in top], pa.binary()).take(each), pa.array(balls).take(each), pa.array([v.tobytes() for v in x], pa.binary()).take(each)],
                        names=["dim", "pivot", "vec_id", "described", "ball", "v"],
                    )

    return own.mapInArrow(describe, "dim int, pivot int, vec_id long, described binary, ball int, v binary")


def opened(t: pa.Table) -> tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The pivot of an inverted list, and the ids, descriptions, balls and vectors of its entries."""
    ids = t["vec_id"].to_numpy()
    described = np.frombuffer(b"".join(t["described"].to_pylist()), np.int32).reshape(len(ids), -1)
    x = np.frombuffer(b"".join(t["v"].to_pylist()), np.float32).reshape(-1, t["dim"][0].as_py())
    return t["pivot"][0].as_py(), ids, described, t["ball"].to_numpy(), x


def near_vectors(vectors: DataFrame, cosine: float = COSINE, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(vec_a, vec_b), vec_a < vec_b, of pairs of one dimension whose cosine is at least `cosine` and that share one of their nearest pivots.

    Vectors with a null id, null or not finite elements or no length are in no pair. A pair of repeated rows is
    reported once, and an id is never paired with itself. An empty table gives an empty result; other columns are
    not looked at.
    """
    spark = vectors.sparkSession
    own = usable(vectors, id_col, vector_col)
    pivots = choose_pivots(own, cosine)
    if not pivots:
        return spark.createDataFrame([], "vec_a long, vec_b long")

    def verify(t: pa.Table) -> pa.Table:
        pivot, ids, described, _, x = opened(t)
        found = list(list_pairs(pivot, ids, described, x, cosine))
        a, b = (np.concatenate([f[i] for f in found]) if found else np.zeros(0, np.int64) for i in (0, 1))
        return pa.table({"vec_a": a, "vec_b": b})

    return inverted_lists(own, pivots, cosine).groupBy("dim", "pivot").applyInArrow(verify, "vec_a long, vec_b long").distinct()


def near_vector_classes(vectors: DataFrame, cosine: float = COSINE, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(vec_id, class_id, links): a row for every id that is not null.

    links counts the vectors of other ids of the same dimension whose cosine is at least `cosine` and that share one of the
    nearest pivots. class_id is the least id of what links connect, the id itself where there are none. An id and a vector that
    are repeated count once. An id with several vectors has the links of all of them. Null vectors, null or not finite elements and
    vectors of no length have no links. An empty table gives an empty result; other columns are not looked at.
    """
    every = vectors.select(F.col(id_col).cast("long").alias("vec_id")).where("vec_id IS NOT NULL").distinct()
    own = usable(vectors, id_col, vector_col)
    if not own.groupBy("vec_id").count().where("count > 1").isEmpty():
        own = own.distinct()
    pivots = choose_pivots(own, cosine)
    if not pivots:
        return every.select("vec_id", F.col("vec_id").alias("class_id"), F.lit(0).cast("long").alias("links"))

    def count(t: pa.Table) -> pa.Table:
        return pa.table(dict(zip(("vec_id", "links", "low"), list_links(*opened(t), cosine))))

    found, _ = write_shared(inverted_lists(own, pivots, cosine).groupBy("dim", "pivot").applyInArrow(count, "vec_id long, links long, low long"))
    links = found.groupBy("vec_id").agg(F.sum("links").alias("links"))
    roots = components(found.select(F.col("vec_id").alias("src"), F.col("low").alias("dst"))).withColumnRenamed("node", "vec_id")
    return every.join(links, "vec_id", "left").join(roots, "vec_id", "left").select("vec_id", F.coalesce("root", "vec_id").alias("class_id"), F.coalesce("links", F.lit(0).cast("long")).alias("links"))


def op2_pivot_near_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vector_classes(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


def with_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The embeddings and a near copy of each (cosine about 0.995), made by a formula."""
    e = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    moved = F.transform("embedding", lambda x, i: (x.cast("double") + (((i + 1) * 7 + F.col("vec_id") * 3) % 11 - 5) * 0.004).cast("float"))
    return e.unionByName(e.select((F.col("vec_id") + 10_000_000).alias("vec_id"), moved.alias("embedding")))


def near_vector_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(with_copies(spark, sf_dir))


def near_vector_copy_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vector_classes(with_copies(spark, sf_dir))


def classes_sql(every: str) -> str:
    """Rows like near_vector_classes of the entries `every`, by brute force over all pairs."""
    return f"""
WITH RECURSIVE every AS ({every}),
entries AS (SELECT DISTINCT vec_id, embedding FROM every WHERE vec_id IS NOT NULL),
links AS MATERIALIZED (
  SELECT a.vec_id AS src, b.vec_id AS dst FROM entries a JOIN entries b ON a.vec_id <> b.vec_id
  WHERE list_cosine_similarity(a.embedding, b.embedding) >= {COSINE}),
reached AS (
  SELECT DISTINCT src AS vec_id, src AS other FROM links
  UNION SELECT r.vec_id, l.dst FROM reached r JOIN links l ON l.src = r.other)
SELECT i.vec_id, coalesce(c.class_id, i.vec_id) AS class_id, coalesce(n.links, 0) AS links
FROM (SELECT DISTINCT vec_id FROM entries) i
LEFT JOIN (SELECT vec_id, min(other) AS class_id FROM reached GROUP BY vec_id) c ON c.vec_id = i.vec_id
LEFT JOIN (SELECT src, count(*) AS links FROM links GROUP BY src) n ON n.src = i.vec_id
"""


COPIES = """
  SELECT vec_id, embedding FROM embeddings UNION ALL
  SELECT vec_id + 10000000, list_transform(embedding, lambda x, i: CAST(CAST(x AS DOUBLE) + ((i * 7 + vec_id * 3) % 11 - 5) * 0.004 AS FLOAT)) FROM embeddings"""

COPIES_SQL = f"""
WITH every AS ({COPIES})
SELECT DISTINCT a.vec_id AS vec_a, b.vec_id AS vec_b FROM every a JOIN every b ON a.vec_id < b.vec_id
WHERE list_cosine_similarity(a.embedding, b.embedding) >= {COSINE}
"""

#: All pairs, by brute force. The index is approximate by design; pairs this close share their pivots. The embeddings of sf0.001, sf0.01 and sf0.1
#: have no pair that is so near, so near_vector_copies and near_vector_copy_classes look at them together with copies.
OP2_SQL = classes_sql("SELECT vec_id, embedding FROM embeddings")
COPY_CLASSES_SQL = classes_sql(COPIES)
