"""Near-duplicate documents by SimHash, searched exactly with pigeonring filtering.

A fingerprint has 128 bits in a ring of m boxes, 16 of 8 bits or, for a larger `tau`, tau + 1 of
nearly equal size (`layout`). If two fingerprints differ in at most `tau` bits, then some box begins a
chain in which, for every length l, the first l boxes differ in at most l*tau/m bits in all (the strong
form of the pigeonhole principle on a ring). As tau < m, the first box of that chain is equal, the first
two differ in at most one bit, and so on, so that candidates come from

1. a shuffle by (box number, box value): equal first boxes meet. For a large corpus upper bits of the next box join the key, so that groups
   grow in number and not in size; an entry also goes to the keys that differ in one of these bits, as the chain's budget allows;
2. within it, all pairs of a small group; in a larger one a lookup of the chain's next boxes under each
   of the bit masks that their budgets allow (a table of where each value of these boxes begins);
3. the full distance, and the budgets of all longer chains.

The threshold is set by what near copies of texts need (README has the recall against Jaccard similarity), not by the boxes.

No pair within `tau` is missed, and no bucket is capped. Fingerprints that are equal are one
entry from the start, so that thousands of copies cost as much as one. Each reducer passes on
a spanning forest of the pairs that it found, not the pairs, so a family of k near copies
leaves O(k) edges; connected components of those edges are the groups.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import U, drop_shared, flat_bytes, hash_runs, mix, slices, text_column, token_bounds, write_shared

BOXES = 16
TAU = 20
#: A chain is looked up by boxes of at least so many bits, the first included.
_KEY_BITS = 23
#: In a group of at most so many entries all pairs are compared.
_SMALL = 1024
#: Entries that a group of the shuffle may have on average before its key takes another bit.
GROUP_ENTRIES = 1 << 20
#: Words looked at together when a slice is fingerprinted.
_BLOCK = 1 << 17
#: Pairs that are expanded at once.
_PAIRS = 1 << 20


def fingerprints_of(col: pa.Array, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    """128-bit SimHash (two uint64) of the set of tokens of each row, and the rows' token counts."""
    data, offsets = flat_bytes(col, lo, hi)
    first, last, rows = token_bounds(data, offsets)
    counts = np.diff(rows)
    # one sort of (row, hash) finds each row's distinct tokens
    bits = U(24)  # of the row; the hash keeps its upper 40 bits whatever the slice, so that equal texts have equal fingerprints
    key = (np.repeat(np.arange(hi - lo, dtype=U), counts) << (U(64) - bits)) | (hash_runs(data, first, last) >> bits)
    key.sort()
    keep = np.ones(len(key), bool)
    keep[1:] = key[1:] != key[:-1]
    key = key[keep]
    row = (key >> (U(64) - bits)).astype(np.int64)
    key = key << bits
    votes = np.zeros((hi - lo, 128), np.int32)
    for at in range(0, len(key), _BLOCK):
        k, r = key[at : at + _BLOCK], row[at : at + _BLOCK]
        planes = np.unpackbits(np.stack([mix(k + U(1)), mix(k + U(2))], 1).view(np.uint8).reshape(len(k), 16), axis=1)
        starts = np.flatnonzero(np.concatenate(([True], r[1:] != r[:-1])))
        sums = np.add.reduceat(planes, starts, axis=0, dtype=np.int32)
        size = np.diff(np.append(starts, len(r)))
        votes[r[starts]] += 2 * sums - size[:, None].astype(np.int32)
    return np.packbits(votes > 0, axis=1).view(U), counts


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, h1, h2) of every document that has an id and at least one token."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col, ids = text_column(batch, "text"), batch.column("doc_id")
            for lo, hi in slices(col):
                fp, n = fingerprints_of(col, lo, hi)
                fp = fp.view(np.int64)
                some = np.flatnonzero(n)
                yield pa.RecordBatch.from_arrays([ids.slice(lo, hi - lo).take(pa.array(some)), pa.array(fp[some, 0]), pa.array(fp[some, 1])], names=["doc_id", "h1", "h2"])

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return own.where("doc_id IS NOT NULL AND text IS NOT NULL").mapInArrow(run, "doc_id long, h1 long, h2 long")


def layout(tau: int) -> list[tuple[int, int]]:
    """(first bit, bits) of each box: more boxes than tau, so that a chain begins with an equal box."""
    m = max(BOXES, tau + 1)
    edges = [128 * b // m for b in range(m + 1)]
    return [(lo, hi - lo) for lo, hi in zip(edges, edges[1:])]


def box_values(fp: np.ndarray, lo: int, bits: int) -> np.ndarray:
    """The value of bits lo .. lo+bits-1 of each fingerprint; bit 0 is the lowest of the first word."""
    word, at = divmod(lo, 64)
    value = fp[:, word] >> U(at)
    if at + bits > 64:
        value = value | fp[:, word + 1] << U(64 - at)
    return value & U((1 << bits) - 1)


def chain(box: int, tau: int) -> list[int]:
    """The boxes after `box` that are looked up with it."""
    boxes = layout(tau)
    out, bits = [], boxes[box][1]
    while bits < _KEY_BITS:
        out.append((box + len(out) + 1) % len(boxes))
        bits += boxes[out[-1]][1]
    return out


@cache
def chain_masks(tau: int, box: int = 0) -> np.ndarray:
    """The differences of the boxes after a chain's first that its budgets allow, the first of them uppermost."""
    boxes = layout(tau)
    masks = [(0, 0)]
    for length, b in enumerate(chain(box, tau), 2):
        bits = boxes[b][1]
        masks = [(old << bits | sum(1 << i for i in c), used + n) for old, used in masks for n in range(min(bits, tau * length // len(boxes) - used) + 1) for c in combinations(range(bits), n)]
    return np.array(sorted(m for m, _ in masks), np.int64)


def viable_start(diff: np.ndarray, tau: int) -> np.ndarray:
    """The first box that begins a chain within budget at every length, of rows of box distances; their number where there is none."""
    m = diff.shape[1]
    ring = np.concatenate([diff, diff[:, :-1]], axis=1)
    limits = np.array([tau * n // m for n in range(1, m + 1)], np.int32)
    best = np.full(len(diff), m, np.int64)
    for start in range(m - 1, -1, -1):
        ok = (np.cumsum(ring[:, start : start + m], axis=1, dtype=np.int32) <= limits).all(axis=1)
        best[ok] = start
    return best


def group_candidates(key: np.ndarray, masks: np.ndarray, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs of sorted keys of so many bits that differ by one of the masks; a small group's are all its pairs."""
    rows = np.arange(len(key))
    if len(key) <= _SMALL:
        yield from expand_all(rows, rows + 1, len(key) - 1 - rows)
        return
    begin = np.zeros((1 << bits) + 1, np.int64)
    np.cumsum(np.bincount(key, minlength=1 << bits), out=begin[1:])
    for mask in masks:
        want = key ^ mask
        lo = np.maximum(begin[want], rows + 1)  # each pair once; a mask finds both directions
        yield from expand_all(rows, lo, begin[want + 1] - lo)


def near_pairs(box: np.ndarray, ids: np.ndarray, fp: np.ndarray, tau: int, sub: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs of entries of equal (box number, box value) whose chain from that box is viable and
    which lie within tau; each pair is given for the first of its viable boxes only. sub: a further part of the group's key."""
    boxes = layout(tau)
    sub = np.zeros(len(fp), np.int64) if sub is None else sub
    value, rest, bits = (np.zeros(len(fp), np.int64) for _ in range(3))
    for b in np.unique(box):
        mine = np.flatnonzero(box == b)
        value[mine] = box_values(fp[mine], *boxes[b])
        for c in chain(b, tau):
            rest[mine] = rest[mine] << boxes[c][1] | box_values(fp[mine], *boxes[c]).astype(np.int64)
            bits[mine] += boxes[c][1]
    order = np.lexsort((rest, sub, value, box))
    box, value, sub, rest, bits, fp = box[order], value[order], sub[order], rest[order], bits[order], fp[order]
    edges = np.flatnonzero(np.concatenate(([True], (box[1:] != box[:-1]) | (value[1:] != value[:-1]) | (sub[1:] != sub[:-1]), [True]))) if len(box) else []
    masks = {b: chain_masks(tau, b) for b in np.unique(box).tolist()}
    for lo, hi in zip(edges[:-1], edges[1:]):
        for a, b in group_candidates(rest[lo:hi], masks[int(box[lo])], int(bits[lo])):
            a, b = a + lo, b + lo
            near = np.bitwise_count(fp[a] ^ fp[b]).sum(axis=1, dtype=np.int32) <= tau
            a, b = a[near], b[near]
            if len(a):
                gap = fp[a] ^ fp[b]
                mine = viable_start(np.stack([np.bitwise_count(box_values(gap, *x)) for x in boxes], 1).astype(np.int32), tau) == box[a]
                yield order[a[mine]], order[b[mine]]


def expand_all(left: np.ndarray, lo: np.ndarray, n: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """`expand` of any number of pairs, in parts of about _PAIRS."""
    busy = np.flatnonzero(n > 0)
    ends = np.cumsum(n[busy])
    at = 0
    while at < len(busy):
        base = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, base + _PAIRS, "right")))
        part = busy[at:to]
        at = to
        yield from expand(left[part], lo[part], n[part])


def expand(left: np.ndarray, lo: np.ndarray, n: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (left[i], lo[i] .. lo[i]+n[i]-1), a bounded number at a time."""
    if len(left) == 1 and n[0] > _PAIRS:
        for at in range(0, int(n[0]), _PAIRS):
            m = min(_PAIRS, int(n[0]) - at)
            yield np.repeat(left, m), lo[0] + np.arange(at, at + m)
        return
    start = np.cumsum(n) - n
    yield np.repeat(left, n), np.repeat(lo - start, n) + np.arange(int(n.sum()))


def forest(parent: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Join the components of the pairs (a, b) in parent, whose roots point to themselves (lowest index wins)."""

    def root(x: np.ndarray) -> np.ndarray:
        while True:
            up = parent[x]
            if (up == parent[up]).all():
                return up
            parent[x] = parent[up]

    while len(a):
        a, b = root(a), root(b)
        open_ = a != b
        a, b = a[open_], b[open_]
        if len(a):
            np.minimum.at(parent, np.maximum(a, b), np.minimum(a, b))


def key_bits(entries: int, tau: int = TAU, group_entries: int = GROUP_ENTRIES) -> int:
    """Bits of the next box in the shuffle's key, so that groups have about `group_entries` of so many entries at most."""
    boxes = layout(tau)
    bits, narrow = 0, min(b for _, b in boxes)
    while bits < narrow and (1 + bits) * entries / (1 << narrow + bits) > group_entries:
        bits += 1
    return bits


def group_edges(entries: DataFrame, tau: int = TAU, sub_bits: int = 0) -> DataFrame:
    """entries: (doc_id, h1, h2), distinct fingerprints. Edges (src, dst), dst < src, that connect
    exactly what pairs within tau connect. sub_bits: upper bits of the next box that are part of the shuffle's key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches, schema=None) if (batches := list(batches)) else None
        if table is None or not table.num_rows:
            return
        ids, box = table["doc_id"].to_numpy(), table["box"].to_numpy().astype(np.int64)
        fp = np.stack([table["h1"].to_numpy(), table["h2"].to_numpy()], 1).view(U)
        # entries appear once for each box; give them one node each
        nodes, node = np.unique(ids, return_inverse=True)
        parent = np.arange(len(nodes))
        for a, b in near_pairs(box, ids, fp, tau, table["sub"].to_numpy().astype(np.int64)):
            forest(parent, node[a], node[b])
        while (parent != parent[parent]).any():
            parent = parent[parent]
        child = np.flatnonzero(parent != np.arange(len(nodes)))
        yield pa.RecordBatch.from_arrays([pa.array(nodes[child]), pa.array(nodes[parent[child]])], names=["src", "dst"])

    def value(lo: int, bits: int) -> Column:
        """box_values in Spark."""
        word, at = divmod(lo, 64)
        out = F.shiftrightunsigned(("h1", "h2")[word], at)
        if at + bits > 64:
            out = out.bitwiseOR(F.shiftleft("h2", 64 - at))
        return out.bitwiseAND(F.lit((1 << bits) - 1))

    boxes = layout(tau)
    values = [value(*b) for b in boxes]
    if not sub_bits:
        boxed = entries.select("doc_id", "h1", "h2", F.posexplode(F.array(*values)).alias("box", "value")).withColumn("sub", F.lit(0))
    else:
        # a chain's first two boxes may differ in 2 * tau // m bits, which is one at most
        flips = [0, *(1 << i for i in range(sub_bits))] if 2 * tau // len(boxes) else [0]
        upper = [F.shiftright(values[(b + 1) % len(boxes)], boxes[(b + 1) % len(boxes)][1] - sub_bits) for b in range(len(boxes))]
        keys = F.array(*[F.struct(F.lit(b).alias("box"), v.alias("value"), u.bitwiseXOR(F.lit(flip)).cast("int").alias("sub")) for b, (v, u) in enumerate(zip(values, upper)) for flip in flips])
        boxed = entries.select("doc_id", "h1", "h2", F.inline(keys))
    return boxed.repartition("box", "value", "sub").select("doc_id", "h1", "h2", "box", "sub").mapInArrow(run, "src long, dst long")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) of every node of the edges (src, dst): root is the least node of its component.

    Alternating star contraction: every round links the larger neighbours of a node, then the
    smaller ones, to its least neighbour; the number of rounds grows with the logarithm of a
    component's length, and the last one finds nothing to move. Each round is written to the shared folder, so that nothing is
    recomputed when an executor is lost.
    """
    spark = edges.sparkSession
    old: list[str] = []
    now, path = write_shared(edges.where("src <> dst").select("src", "dst").distinct())
    while True:
        both = now.select("src", "dst").unionByName(now.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        least = both.groupBy("src").agg(F.least(F.min("dst"), F.col("src")).alias("low"))
        large = both.join(least, "src").where("dst > src").select(F.col("dst").alias("src"), F.col("low").alias("dst")).distinct()
        low = large.groupBy("src").agg(F.min("dst").alias("low"))
        small = large.join(low, "src")
        small = small.select("src", F.col("low").alias("dst")).unionByName(small.where("dst <> low").select(F.col("dst").alias("src"), F.col("low").alias("dst"))).where("src <> dst").distinct()
        nxt, new_path = write_shared(small)
        moved = nxt.join(now, ["src", "dst"], "left_anti").limit(1).count() + now.join(nxt, ["src", "dst"], "left_anti").limit(1).count()
        old.append(path)
        now, path = nxt, new_path
        if not moved:
            drop_shared(spark, *old)
            return now.select(F.col("src").alias("node"), F.col("dst").alias("root"))


def near_duplicates(docs: DataFrame, tau: int = TAU, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, keeper) of every document that is in a group of two or more; keeper is the least id of the group.

    A group is a connected component of "fingerprints within tau bits". Documents whose id or text is null,
    and texts without a token, belong to no group. Repeated rows (same id) are one document here. An empty
    table gives an empty result; other columns are not looked at. Texts of any length are taken whole.
    """
    fps, _ = write_shared(fingerprints(docs, id_col, text_col))
    entries = fps.groupBy("h1", "h2").agg(F.min("doc_id").alias("doc_id"))
    roots = components(group_edges(entries, tau, key_bits(fps.count(), tau)))
    lead = entries.withColumnRenamed("doc_id", "node").join(roots, "node", "left").select("h1", "h2", F.coalesce("root", "node").alias("keeper"))
    members = fps.join(lead, ["h1", "h2"]).select("doc_id", "keeper").distinct()
    # a copy of a lone fingerprint has another id than its keeper; a keeper is shown if it keeps something
    copies = members.where("doc_id <> keeper")
    return copies.unionByName(copies.select(F.col("keeper").alias("doc_id"), "keeper").distinct())


def op5_simhash_near_dups(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    return near_duplicates(documents(spark, sf_dir))


def keep_one_of_each(docs: DataFrame, tau: int = TAU, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, less every document that a group's keeper stands for.

    Of rows that repeat both id and text one stays; documents in no group, null ids and null texts stay.
    """
    copies = near_duplicates(docs, tau, id_col, text_col).where("doc_id <> keeper").select(F.col("doc_id").alias(id_col)).distinct()
    left = docs.join(copies.hint("shuffle_hash"), id_col, "left_anti").select(docs.columns)
    again, _ = write_shared(docs.where(F.col(id_col).isNotNull()).groupBy(id_col).count().where("count > 1").select(id_col))
    if again.isEmpty():
        return left
    return left.join(again, id_col, "left_anti").select(docs.columns).unionByName(left.join(again, id_col, "left_semi").dropDuplicates([id_col, text_col]).select(docs.columns))
