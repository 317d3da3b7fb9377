"""Byte-pair encoding and decoding in batched numpy merge rounds.

The vocabulary is a public rank file; its path is a parameter, and it is a constant of bounded size that is
broadcast. Every way to put a token together from two others is a pair key (left id, right id); the sorted
keys are searched for all neighbours of all words at once. A slice of documents is split into words, and its
distinct words lie as symbols in one flat array. In each round every word that can still merge applies its
lowest-rank pair wherever that occurs in it (from the left, where occurrences overlap), and only those words go
on. A word of n symbols is done after at most as many rounds as it has distinct merges, each over what is left of it; for a word of
thousands of symbols that would be quadratic, so words of more than LONG bytes take their merges from a heap instead.
"""

from __future__ import annotations

import base64
import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, flat_bytes, slices, text_column

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
_NONE = np.int64(1) << 40
LONG = 1024


class Vocabulary:
    """Tables of a rank file (lines of base64 token and rank)."""

    def __init__(self, data: bytes, pattern: str = PATTERN):
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in data.splitlines() if line.strip())}
        self.pattern = regex.compile(pattern)
        self.byte_ids = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        keys, merged = [], []
        for token, rank in ranks.items():
            for cut in range(1, len(token)):
                left, right = ranks.get(token[:cut]), ranks.get(token[cut:])
                if left is not None and right is not None:
                    keys.append(left << 32 | right)
                    merged.append(rank)
        order = np.argsort(np.array(keys, np.int64))
        self._pairs: dict[int, int] | None = None
        self.keys, self.merged = np.array(keys, np.int64)[order], np.array(merged, np.int64)[order]
        by_id = sorted((rank, token) for token, rank in ranks.items())
        lengths = np.zeros(by_id[-1][0] + 2, np.int64)
        for rank, token in by_id:
            lengths[rank + 1] = len(token)
        self.starts = np.cumsum(lengths)
        self.bytes = np.frombuffer(b"".join(token for _, token in by_id), np.uint8)

    def ranks_of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The token that each pair merges to, or _NONE."""
        key = left << 32 | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.merged[at], _NONE)

    def merge_long(self, symbols: np.ndarray) -> list[int]:
        """Tokens of one long word: neighbours in a linked list, candidates in a heap by rank and place."""
        if self._pairs is None:
            self._pairs = dict(zip(self.keys.tolist(), self.merged.tolist()))
        pairs, ids, n = self._pairs, symbols.tolist(), len(symbols)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        rank = [*self.ranks_of(symbols[:-1], symbols[1:]).tolist(), int(_NONE)]
        none = int(_NONE)
        heap = [(r, i) for i, r in enumerate(rank) if r != none]
        heapq.heapify(heap)
        while heap:
            r, i = heapq.heappop(heap)
            if rank[i] != r:
                continue  # merged away or changed meanwhile
            gone = after[i]
            ids[i], after[i], rank[gone] = r, after[gone], -1
            if after[i] < n:
                before[after[i]] = i
                rank[i] = pairs.get(r << 32 | ids[after[i]], none)
                if rank[i] != none:
                    heapq.heappush(heap, (rank[i], i))
            else:
                rank[i] = none
            left = before[i]
            if left >= 0:
                rank[left] = pairs.get(ids[left] << 32 | r, none)
                if rank[left] != none:
                    heapq.heappush(heap, (rank[left], left))
        out, i = [], 0
        while i < n:
            out.append(ids[i])
            i = after[i]
        return out

    def encode_words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of all words in one array, and where each word's begin (len(words) + 1 long)."""
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        symbols = self.byte_ids[np.frombuffer(b"".join(words), np.uint8)]
        word = np.repeat(np.arange(len(words)), lengths)
        done_ids, done_words, done_at = [], [], []
        at = np.arange(len(symbols))  # orders the symbols of a word
        if (lengths > LONG).any():
            begins = np.cumsum(lengths) - lengths
            for k in np.flatnonzero(lengths > LONG):
                ids = np.array(self.merge_long(symbols[begins[k] : begins[k] + lengths[k]]), np.int64)
                done_ids.append(ids)
                done_words.append(np.full(len(ids), k))
                done_at.append(begins[k] + np.arange(len(ids)))
            stay = np.repeat(lengths <= LONG, lengths)
            symbols, word, at = symbols[stay], word[stay], at[stay]
        rank = np.full(len(symbols), _NONE)  # of each symbol's pair with the next one of its word
        inner = np.flatnonzero(word[1:] == word[:-1])
        rank[inner] = self.ranks_of(symbols[inner], symbols[inner + 1])
        while len(symbols):
            starts = np.flatnonzero(np.concatenate(([True], word[1:] != word[:-1])))
            sizes = np.diff(np.append(starts, len(word)))
            least = np.minimum.reduceat(rank, starts)
            ends = np.repeat(least == _NONE, sizes)
            if ends.any():
                done_ids.append(symbols[ends])
                done_words.append(word[ends])
                done_at.append(at[ends])
            hit = np.flatnonzero(~ends & (rank == np.repeat(least, sizes)))
            # of occurrences that overlap (neighbours in a run of one symbol) every other one merges
            changed = np.zeros(len(symbols), bool)
            if len(hit):
                fresh = np.concatenate(([True], hit[1:] != hit[:-1] + 1))
                turn = np.arange(len(hit)) - np.maximum.accumulate(np.where(fresh, np.arange(len(hit)), 0))
                hit = hit[turn % 2 == 0]
                symbols[hit] = rank[hit]
                ends[hit + 1] = True
                changed[hit] = True
                changed[hit[hit > 0] - 1] = True
            stay = ~ends
            symbols, word, at, rank = symbols[stay], word[stay], at[stay], rank[stay]
            # only pairs with a merged symbol are looked up again
            again = np.flatnonzero(changed[stay])
            rank[again] = _NONE
            again = again[again < len(symbols) - 1]
            again = again[word[again] == word[again + 1]]
            rank[again] = self.ranks_of(symbols[again], symbols[again + 1])
        if not done_ids:
            return np.zeros(0, np.int32), np.zeros(len(words) + 1, np.int64)
        ids, place = np.concatenate(done_ids), np.concatenate(done_at)
        owner = np.concatenate(done_words)
        ids = ids[np.argsort(place)].astype(np.int32)
        return ids, np.concatenate(([0], np.cumsum(np.bincount(owner, minlength=len(words)))))

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of all texts in one array, and where each text's begin."""
        found = [self.pattern.findall(t) for t in texts]
        counts = np.fromiter(map(len, found), np.int64, len(found))
        flat = np.empty(int(counts.sum()), object)
        flat[:] = [w for f in found for w in f]
        code, unique = pd.factorize(flat)
        ids, starts = self.encode_words([w.encode("utf-8") for w in unique])
        lengths = np.diff(starts)[code]
        ends = np.cumsum(lengths)
        picked = ids[np.repeat(starts[:-1][code] - (ends - lengths), lengths) + np.arange(int(ends[-1]) if len(ends) else 0)]
        return picked, np.concatenate(([0], ends))[np.concatenate(([0], np.cumsum(counts)))]

    def decode(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of the tokens in one array, and where each token's begin."""
        begin = self.starts[ids]
        lengths = self.starts[ids.astype(np.int64) + 1] - begin
        ends = np.cumsum(lengths)
        return self.bytes[np.repeat(begin - (ends - lengths), lengths) + np.arange(int(ends[-1]) if len(ends) else 0)], np.concatenate(([0], ends))


_loaded: dict[int, Vocabulary] = {}


def _vocabulary(data: bytes, pattern: str) -> Vocabulary:
    key = hash((data, pattern))
    if key not in _loaded:
        _loaded[key] = Vocabulary(data, pattern)
    return _loaded[key]


def encode(docs: DataFrame, vocabulary: str = VOCABULARY, pattern: str = PATTERN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, tokens, exact) of every row of docs; exact says that the tokens decode to the text's bytes.

    A null text has null tokens, n_tokens and exact; an empty one has no tokens. Repeated rows, null ids and texts of any
    length are encoded like others; an empty table gives an empty result; other columns are not looked at.
    """
    with open(vocabulary, "rb") as f:
        shared = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = _vocabulary(shared.value, pattern)
        for batch in batches:
            col, doc_ids = text_column(batch, "text"), batch.column("doc_id")
            for lo, hi in slices(col):
                part = col.slice(lo, hi - lo)
                null = part.is_null()
                texts = part.fill_null("")
                ids, starts = v.encode(texts.to_pylist())
                data, at = v.decode(ids)
                raw, begins = flat_bytes(col, lo, hi)
                edges = at[starts]
                exact = np.diff(edges) == np.diff(begins)
                if exact.all():
                    off = np.flatnonzero(raw != data)
                    exact[np.searchsorted(begins, off, "right") - 1] = False
                else:  # some text does not even have its length
                    exact = np.array([bool(x) and np.array_equal(raw[begins[i] : begins[i + 1]], data[edges[i] : edges[i + 1]]) for i, x in enumerate(exact)])
                gone = null.to_numpy(zero_copy_only=False)
                offsets = pa.array(starts.astype(np.int32), mask=np.append(gone, False))
                yield pa.RecordBatch.from_arrays(
                    [doc_ids.slice(lo, hi - lo), pa.array(np.diff(starts), mask=gone), pa.ListArray.from_arrays(offsets, pa.array(ids)), pa.array(exact, mask=gone)], names=["doc_id", "n_tokens", "tokens", "exact"]
                )

    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return own.mapInArrow(run, "doc_id long, n_tokens long, tokens array<int>, exact boolean")


def decode(encoded: DataFrame, vocabulary: str = VOCABULARY) -> DataFrame:
    """(doc_id, text) of (doc_id, tokens). Bytes that are not UTF-8 (of tokens that were cut) become U+FFFD. Null tokens give a null text."""
    with open(vocabulary, "rb") as f:
        shared = encoded.sparkSession.sparkContext.broadcast(f.read())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = _vocabulary(shared.value, PATTERN)
        for batch in batches:
            tokens = batch.column("tokens")
            texts: list[str | None] = []
            for row in range(len(tokens)):
                if not tokens[row].is_valid:
                    texts.append(None)
                    continue
                data, _ = v.decode(tokens[row].values.to_numpy(zero_copy_only=False))
                texts.append(data.tobytes().decode("utf-8", "replace"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "tokens").mapInArrow(run, "doc_id long, text string")


def op9_bpe_encode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(documents(spark, sf_dir))
