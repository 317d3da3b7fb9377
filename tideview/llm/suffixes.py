"""Repeated passages by a depth-limited radix sort of all token suffixes.

Suffixes are ordered only through their first `threshold` tokens, by most-significant-digit
passes. A digit is the fingerprint of half the threshold's tokens, so that two suffixes agree
in all digits exactly when their first `threshold` tokens agree (but for a collision of the
fingerprints, whose bits grow with the number of buckets).

* Pass 1, across the cluster: the leading bits of the first digit choose a bucket. A slice of
  documents sends one row to each bucket, with the rest of both digits (8 bytes a suffix) and the
  gaps between positions (about one byte after the shuffle's compression).
* Pass 2, within a bucket: order by the rest of the first digit; suffixes that are alone leave.
* Pass 3: order each remaining group by the second digit; suffixes that are alone leave.

A document is its id and, where rows repeat an id, the hash of its text (the mark): rows that are equal in both are one document, rows that
share an id only are two. Where ids are unique marks are not sent at all.

The groups that are left are the repeated windows. In each, the window that comes first by
(document id, mark, position) is the original, the others are copies that point to it. Copies go back
to their documents in one more shuffle and runs of copies with one source become a span.
The number of buckets follows the corpus, so a bucket has about `bucket_keys` suffixes at any size.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U, documents, drop_shared, flat_bytes, fresh, mix, powers, slices, text_column, token_bounds, token_hashes, write_shared

THRESHOLD = 50
BUCKET_KEYS = 2 << 20
_B = 0xD1342543DE82EF95
_B_INV = pow(_B, -1, 1 << 64)
SPAN = "doc_id long, mark long, begin_word int, end_word int, first_doc_id long, first_begin_word int"


def window_hashes(h: np.ndarray, widths: tuple[int, ...]) -> list[np.ndarray]:
    """For every window of sum(widths) tokens, the fingerprints of its consecutive parts of these widths."""
    depth = sum(widths)
    sums = np.zeros(len(h) + 1, U)
    np.cumsum(h * powers(_B, len(h)), out=sums[1:])
    inverse = powers(_B_INV, len(h))
    count, at, out = len(h) - depth + 1, 0, []
    for width in widths:
        out.append(mix((sums[at + width : at + width + count] - sums[at : at + count]) * inverse[at : at + count]))
        at += width
    return out


def planes(values: np.ndarray) -> bytes:
    """Bytes of the integers, all lowest bytes first, then all next ones: small values leave runs of zeros to compress."""
    return np.ascontiguousarray(values.view(np.uint8).reshape(-1, values.itemsize).T).tobytes()


def unplanes(data: bytes, kind: type) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(size, -1).T).view(kind).ravel()


def runs_of(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and length of each run of equal values."""
    starts = np.flatnonzero(np.concatenate(([True], values[1:] != values[:-1])))
    return starts, np.diff(np.append(starts, len(values))).astype(np.int32)


def gaps_within(starts: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Differences to the value before; at a run's start the value itself."""
    out = values.copy()
    out[1:] -= values[:-1]
    out[starts] = values[starts]
    return out


def undo_gaps(counts: np.ndarray, gaps: np.ndarray) -> np.ndarray:
    total = np.cumsum(gaps)
    starts = np.cumsum(counts) - counts
    return total - np.repeat(total[starts] - gaps[starts], counts)


def sent(marks: np.ndarray) -> bytes:
    """Marks as bytes; none if all are zero."""
    return marks.astype(np.int64).tobytes() if marks.any() else b""


def marks_of(data: bytes, n: int) -> np.ndarray:
    return np.frombuffer(data, np.int64) if len(data) else np.zeros(n, np.int64)


def scatter(docs: DataFrame, threshold: int, bits: int) -> DataFrame:
    """Pass 1: a row for each (slice, bucket)."""
    widths = (threshold // 2, threshold - threshold // 2)
    schema = "bucket int, rest1 binary, rest2 binary, gaps binary, ids binary, marks binary, counts binary"
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col, doc_ids = text_column(batch, "text"), batch.column("doc_id").to_numpy(zero_copy_only=False)
            marks = batch.column("mark").to_numpy(zero_copy_only=False)
            for lo, hi in slices(col):
                h, rows = token_hashes(col, lo, hi)
                n = np.maximum(np.diff(rows) - threshold + 1, 0)  # windows of each row
                if not n.sum():
                    continue
                row = np.repeat(np.arange(hi - lo), n)
                pos = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
                at = rows[row] + pos
                first, second = (d[at] for d in window_hashes(h, widths))
                bucket = (first >> U(64 - bits)).astype(np.int64) if bits else np.zeros(len(row), np.int64)
                order = np.argsort(bucket.astype(np.uint16) if bits <= 16 else bucket, kind="stable")
                rest1, rest2 = (first << U(bits) >> U(32)).astype(np.uint32)[order], (second >> U(32)).astype(np.uint32)[order]
                row, pos = row[order], pos[order].astype(np.int32)
                edges = np.concatenate(([0], np.cumsum(np.bincount(bucket, minlength=1 << bits))))
                out: list[list] = [[] for _ in names]
                for b in np.flatnonzero(np.diff(edges)):
                    i, j = edges[b], edges[b + 1]
                    starts, counts = runs_of(row[i:j])
                    for to, value in zip(out, (b, rest1[i:j].tobytes(), rest2[i:j].tobytes(), planes(gaps_within(starts, pos[i:j])), doc_ids[lo:hi][row[i:j][starts]].astype(np.int64).tobytes(), sent(marks[lo:hi][row[i:j][starts]]), counts.tobytes())):
                        to.append(value)
                yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32())] + [pa.array(x, pa.binary()) for x in out[1:]], names=names)

    return docs.mapInArrow(run, schema)


def alone(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of a sorted key: which elements have an equal neighbour, and a group number for these."""
    same = key[1:] == key[:-1]
    keep = np.zeros(len(key), bool)
    keep[1:] |= same
    keep[:-1] |= same
    new = np.ones(len(key), bool)
    new[1:] = ~same
    return keep, np.cumsum(new)[keep]


def refine(table: pa.Table, back: int) -> pa.Table:
    """Passes 2 and 3 in one bucket; the copies, as a row for each of `back` groups of documents."""

    def joined(name: str, kind: type) -> np.ndarray:
        return np.concatenate([np.frombuffer(x.as_buffer(), kind) for x in table[name]])

    schema = pa.schema([("part", pa.int32())] + [(x, pa.binary()) for x in ("ids", "marks", "counts", "gaps", "firsts", "shifts")])
    n = sum(len(x.as_buffer()) for x in table["rest1"]) // 4
    key = joined("rest1", np.uint32).astype(U) << U(32) | np.arange(n, dtype=U)
    key.sort()
    keep, group = alone(key >> U(32))
    index = (key[keep] & U(0xFFFFFFFF)).astype(np.int64)
    del key
    key = group.astype(U) << U(32) | joined("rest2", np.uint32)[index].astype(U)
    order = np.argsort(key, kind="stable")
    keep, group = alone(key[order])
    index = index[order[keep]]
    if not len(index):
        return schema.empty_table()
    sizes = [np.frombuffer(c.as_buffer(), np.int32) for c in table["counts"]]
    doc = np.concatenate([np.repeat(np.frombuffer(i.as_buffer(), np.int64), c) for i, c in zip(table["ids"], sizes)])[index]
    mark = np.concatenate([np.repeat(marks_of(m.as_buffer(), len(c)), c) for m, c in zip(table["marks"], sizes)])[index]
    pos = np.concatenate([undo_gaps(np.frombuffer(c.as_buffer(), np.int32), unplanes(g.as_py(), np.int32)) for g, c in zip(table["gaps"], table["counts"])])[index]
    order = np.lexsort((pos, mark, doc, group))
    doc, mark, pos, group = doc[order], mark[order], pos[order], group[order]
    new = np.ones(len(doc), bool)  # a row that is there twice is one document
    new[1:] = (doc[1:] != doc[:-1]) | (mark[1:] != mark[:-1]) | (pos[1:] != pos[:-1]) | (group[1:] != group[:-1])
    doc, mark, pos, group = doc[new], mark[new], pos[new], group[new]
    starts, counts = runs_of(group)
    first, shift = np.repeat(doc[starts], counts), np.repeat(pos[starts], counts) - pos
    copy = np.ones(len(doc), bool)
    copy[starts] = False
    doc, mark, pos, first, shift = doc[copy], mark[copy], pos[copy], first[copy], shift[copy].astype(np.int32)
    if not len(doc):
        return schema.empty_table()
    part = (mix(doc.view(U)) % U(back)).astype(np.int64)
    order = np.lexsort((pos, mark, doc, part))
    doc, mark, pos, first, shift, part = doc[order], mark[order], pos[order], first[order], shift[order], part[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (mark[1:] != mark[:-1])
    row = np.cumsum(new)
    out: list[list] = [[] for _ in schema]
    for i, m in zip(*runs_of(part)):
        cut = slice(i, i + m)
        starts, counts = runs_of(row[cut])
        begin = starts[:1]
        for to, value in zip(out, (part[i], doc[cut][starts].tobytes(), sent(mark[cut][starts]), counts.tobytes(), planes(gaps_within(starts, pos[cut].astype(np.int32))), planes(gaps_within(begin, first[cut])), planes(gaps_within(begin, shift[cut])))):
            to.append(value)
    return pa.table([pa.array(x, f.type) for x, f in zip(out, schema)], schema=schema)


def spans_of(table: pa.Table, threshold: int) -> pa.Table:
    """Runs of copies of one source, of one group of documents."""
    doc, mark, pos, first, shift = [], [], [], [], []
    for row in table.select(["ids", "marks", "counts", "gaps", "firsts", "shifts"]).to_pylist():
        counts = np.frombuffer(row["counts"], np.int32)
        doc.append(np.repeat(np.frombuffer(row["ids"], np.int64), counts))
        mark.append(np.repeat(marks_of(row["marks"], len(counts)), counts))
        pos.append(undo_gaps(counts, unplanes(row["gaps"], np.int32)))
        first.append(np.cumsum(unplanes(row["firsts"], np.int64)))
        shift.append(np.cumsum(unplanes(row["shifts"], np.int32), dtype=np.int32))
    d, m, p, f, s = map(np.concatenate, (doc, mark, pos, first, shift))
    order = np.lexsort((p, m, d))
    d, m, p, f, s = d[order], m[order], p[order], f[order], s[order]
    new = np.ones(len(d), bool)
    new[1:] = (d[1:] != d[:-1]) | (m[1:] != m[:-1]) | (p[1:] != p[:-1] + 1) | (f[1:] != f[:-1]) | (s[1:] != s[:-1])
    at = np.flatnonzero(new)
    last = np.append(at[1:], len(d)) - 1
    return pa.table({"doc_id": d[at], "mark": m[at], "begin_word": p[at].astype(np.int32), "end_word": (p[last] + threshold).astype(np.int32), "first_doc_id": f[at], "first_begin_word": (p + s)[at].astype(np.int32)})


def marked(docs: DataFrame, id_col: str, text_col: str, mark_col: str) -> DataFrame:
    """docs and a mark: the hash of the text where an id is repeated, else zero. Null if the id is."""
    ids = docs.select(F.col(id_col).alias("id")).where("id IS NOT NULL")
    again, path = write_shared(ids.groupBy("id").count().where("count > 1").select("id"))
    if again.isEmpty():
        drop_shared(docs.sparkSession, path)
        return docs.withColumn(mark_col, F.lit(0).cast("long"))
    key = fresh(docs, "again")
    flagged = docs.join(again.withColumnRenamed("id", key), F.col(id_col) == F.col(key), "left")
    return flagged.withColumn(mark_col, F.when(F.col(key).isNull(), F.lit(0)).otherwise(F.coalesce(F.xxhash64(F.col(text_col).cast("string")), F.lit(0))).cast("long")).drop(key)


def marked_passages(docs: DataFrame, threshold: int, bucket_keys: int, id_col: str, text_col: str, mark_col: str) -> DataFrame:
    """repeated_passages of marked documents, with each one's mark."""
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(mark_col).alias("mark")).where("doc_id IS NOT NULL AND text IS NOT NULL")
    size = docs.agg(F.sum(F.octet_length(F.col(text_col).cast("string")))).first()[0] or 0
    bits = max(0, int(size / 6 / bucket_keys).bit_length())
    buckets = 1 << bits
    copies = scatter(own, threshold, bits).groupBy("bucket").applyInArrow(lambda t: refine(t, buckets), "part int, ids binary, marks binary, counts binary, gaps binary, firsts binary, shifts binary")
    return copies.groupBy("part").applyInArrow(lambda t: spans_of(t, threshold), SPAN)


def repeated_passages(docs: DataFrame, threshold: int = THRESHOLD, bucket_keys: int = BUCKET_KEYS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Spans of words [begin_word, end_word) of doc_id in which every window of `threshold` words also occurs
    earlier, in first_doc_id at the same distance from first_begin_word. "Earlier" is by (document id, word).

    A text of fewer words than the threshold, an empty or null text, and a document without an id have no span.
    A window that repeats within its own text is a copy of that text's first one. Equal rows are one document; of different
    texts of one id one is earlier, by a hash. An empty table gives an empty result; other columns are not looked at.
    """
    mark = fresh(docs, "mark")
    return marked_passages(marked(docs, id_col, text_col, mark), threshold, bucket_keys, id_col, text_col, mark).drop("mark")


def cut_repeats(docs: DataFrame, threshold: int = THRESHOLD, bucket_keys: int = BUCKET_KEYS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs, all columns and rows, less every span of repeated_passages in its text. Of each passage one occurrence stays, also where rows repeat an id:
    spans belong to a text, not only to an id, and equal rows stay equal."""
    mark = fresh(docs, "mark")
    own = marked(docs, id_col, text_col, mark)
    return cut_spans(own, marked_passages(own, threshold, bucket_keys, id_col, text_col, mark), id_col, text_col, mark).drop(mark)


def cut_spans(docs: DataFrame, spans: DataFrame, id_col: str = "doc_id", text_col: str = "text", mark_col: str | None = None) -> DataFrame:
    """(all columns of docs, with text_col less the words that the spans cover). Bytes between two kept words stay as they are.
    mark_col: a column of docs that a span's mark must equal."""
    place, key, own = fresh(docs, "spans"), fresh(docs, "span_id"), fresh(docs, "span_mark")
    names = [F.col("doc_id").alias(key), *([F.col("mark").alias(own)] if mark_col else [])]
    lists = spans.groupBy(*names).agg(F.array_sort(F.collect_list(F.struct("begin_word", "end_word"))).alias(place))
    fields = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans, texts = batch.column(place), batch.column(text_col)
            new = texts.to_pylist()
            for i in np.flatnonzero(spans.is_valid().to_numpy(zero_copy_only=False)):
                if new[i] is not None:
                    new[i] = without_words(new[i], [(x["begin_word"], x["end_word"]) for x in spans[int(i)].as_py()])
            yield pa.RecordBatch.from_arrays([pa.array(new, texts.type) if c == text_col else batch.column(c) for c in fields], names=fields)

    same = F.col(id_col) == F.col(key)
    joined = docs.join(lists, same & (F.col(mark_col) == F.col(own)) if mark_col else same, "left").drop(key, own)
    return joined.mapInArrow(run, docs.schema)


def without_words(text: str, spans: list[tuple[int, int]]) -> str:
    """The text less the words of the spans, each with the white space after it."""
    col = pa.array([text], pa.large_string())
    data, offsets = flat_bytes(col, 0, 1)
    first, _, _ = token_bounds(data, offsets)
    keep = np.ones(len(data), bool)
    for begin, end in spans:
        keep[first[begin] : first[end] if end < len(first) else len(data)] = False
    return data[keep].tobytes().decode("utf-8")


def op10_repeated_passages(spark, sf_dir: str) -> DataFrame:
    return repeated_passages(documents(spark, sf_dir))
