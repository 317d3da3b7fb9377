"""Language-model scores of documents by a log-bilinear model, trained with noise-contrastive estimation.

The score of word w after words a (just before) and b (two before) is q(a, b) . out[w] + bias[w], where
q = into[a] C1 + into[b] C2. Training is data parallel: in each round every partition starts from the same
parameters, makes its own minibatch steps over all its tokens (noise words shared by a minibatch, so that scores and
gradients are dense matrix products) and the results are averaged by tokens. All documents take part in the
word counts and in every round.

Scoring is exact. Since exp(q . out[w]) falls into a factor of a and one of b, the normalisers of all contexts
are one matrix product E2 E1^T, and a unit's log-probability is three lookups in tables of 2,048 x 2,048.

A unit is a word, a class of words or UNKNOWN. The most frequent words are units of their own. All other words from
LEAST occurrences on, so more of them the larger the corpus, are in classes by their last letters and their length; such
a word has the class's probability times its share of the class. The rest is UNKNOWN and spelled: a byte trigram model,
counted over just these words, gives the spelling's probability, so that every token has one of its own. What is sent
to the driver is the vocabulary (hash, class and count), trigram counts and the parameters.
"""

from __future__ import annotations

import hashlib
import pickle
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import U, documents, drop_shared, flat_bytes, hash_runs, mix, slices, text_column, token_bounds, write_shared

VOCABULARY, DIM, NOISE, BATCH, ROUNDS, RATE = 2048, 24, 128, 4096, 2, 0.05
UNKNOWN, START = 0, 1
#: Occurrences from which a word is in the vocabulary, and the classes for those that are no unit of their own.
LEAST, CLASSES = 20, 512
#: Ends a spelling, as no byte up to 32 is in a token; 0 is before its first byte.
END = 1
_LETTERS, _PRIOR, _SPELL_BLOCKS = 224, 8.0, 64
_BLOCK_ROWS = 256
#: Tokens whose scores against all noise words are held at once.
_CACHED = 1024


@dataclass
class Spelling:
    """Counts of byte trigrams (before last << 16 | last << 8 | this) of words, each with an END; probabilities back off to shorter ones."""

    codes: np.ndarray
    counts: np.ndarray

    def __post_init__(self) -> None:
        pair = np.bincount(self.codes & 0xFFFF, self.counts, 1 << 16).reshape(256, 256)
        self.before = np.bincount(self.codes >> 8, self.counts, 1 << 16)
        one = (pair.sum(axis=0) + 1) / (pair.sum() + _LETTERS)
        self.two = ((pair + _PRIOR * one) / (pair.sum(axis=1, keepdims=True) + _PRIOR)).ravel()

    def log_prob(self, codes: np.ndarray) -> np.ndarray:
        n = np.zeros(len(codes))
        if len(self.codes):
            at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
            n = np.where(self.codes[at] == codes, self.counts[at], 0)
        return np.log((n + _PRIOR * self.two[codes & 0xFFFF]) / (self.before[codes >> 8] + _PRIOR))


def spelled(data: np.ndarray, first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Trigram codes of the byte runs [first, last), each with its END, and where each run's codes begin."""
    n = last - first + 1
    begin = np.cumsum(n) - n
    if not len(n):
        return np.zeros(0, np.int64), begin
    place = np.arange(int(n.sum())) + np.repeat(first - begin, n)
    this = data[np.minimum(place, len(data) - 1)].astype(np.int64)
    this[begin + n - 1] = END
    before = np.concatenate(([0], this[:-1]))
    before[begin] = 0
    earlier = np.concatenate(([0], before[:-1]))
    earlier[begin] = 0
    return earlier << 16 | before << 8 | this, begin


def shapes(data: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """The class of each token: its last two bytes and its length in steps of three."""
    if not len(first):
        return np.zeros(0, np.int32)
    end = data[last - 1].astype(U) | np.where(last - first > 1, data[last - 2], 0).astype(U) << U(8)
    return (mix(end | (np.minimum(last - first, 18) // 3).astype(U) << U(16)) % U(CLASSES)).astype(np.int32)


@dataclass
class Model:
    hashes: np.ndarray
    """Sorted hashes of the known words (the low 64 bits as int64)."""
    ids: np.ndarray
    """The word number of each of them; 0 is any other word, 1 the start of a text."""
    noise: np.ndarray
    """Share of each word number in the corpus."""
    into: np.ndarray
    out: np.ndarray
    bias: np.ndarray
    mix: np.ndarray
    """C1 above C2."""
    log_share: np.ndarray | None = None
    """Of each known word within its unit; None where every known word is a unit."""
    spelling: Spelling | None = None
    """Of the other words; None: they are one word."""

    def places(self, h: np.ndarray) -> np.ndarray:
        """Where token hashes are among the known words; -1 for other words."""
        h = h.view(np.int64)
        if not len(self.hashes):
            return np.full(len(h), -1)
        # hashes are evenly spread, so their upper bits say about where each of them is
        bits = max(1, len(self.hashes).bit_length())
        if getattr(self, "_begin", None) is None:
            self._begin = np.searchsorted(self.hashes >> (64 - bits), np.arange(-1 << (bits - 1), 1 << (bits - 1)))
            self._padded = np.append(self.hashes, np.iinfo(np.int64).max)
        at = self._begin[(h >> (64 - bits)) + (1 << (bits - 1))]
        open_ = np.flatnonzero(self._padded[at] < h)
        while len(open_):
            at[open_] += 1
            open_ = open_[self._padded[at[open_]] < h[open_]]
        return np.where((self._padded[at] == h) & (at < len(self.hashes)), at, -1)

    def words(self, h: np.ndarray) -> np.ndarray:
        """Unit numbers of token hashes."""
        at = self.places(h)
        return np.where(at >= 0, self.ids[at], UNKNOWN) if len(self.ids) else np.zeros(len(h), np.int64)

    def arrays(self) -> np.ndarray:
        """All parameters as rows of DIM numbers."""
        d = self.into.shape[1]
        pad = np.zeros((-len(self.bias) % d,), np.float32)
        return np.concatenate([self.into, self.out, self.mix, np.concatenate([self.bias, pad]).reshape(-1, d)])

    def with_arrays(self, rows: np.ndarray) -> Model:
        v, d = self.into.shape
        return replace(self, into=rows[:v].copy(), out=rows[v : 2 * v].copy(), bias=rows[2 * v + 2 * d :].ravel()[:v].copy(), mix=rows[2 * v : 2 * v + 2 * d].copy())

    def tables(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """near[a, w] + far[b, w] - norm[b, a] is log P(w | a, b)."""
        d = self.into.shape[1]
        near = self.into @ self.mix[:d] @ self.out.T + self.bias
        far = self.into @ self.mix[d:] @ self.out.T
        near[:, START] = -np.inf  # a text's start is context only
        top1, top2 = near.max(axis=1, keepdims=True), far.max(axis=1, keepdims=True)
        total = np.exp(far - top2) @ np.exp(near - top1).T
        small = np.argwhere(total < 1e-25)  # the two factors have no likely word in common: too small for this sum
        total[total < 1e-25] = 1
        norm = np.log(total) + top2 + top1.T
        for b, a in small:
            both = near[a].astype(np.float64) + far[b]
            norm[b, a] = both.max() + np.log(np.exp(both - both.max()).sum())
        return near, far, norm


def contexts(words: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The word before and the one before that of each token; START before a text."""
    before = np.full(len(words), START)
    before[1:] = words[:-1]
    first = rows[:-1][rows[1:] > rows[:-1]]
    before[first] = START
    earlier = np.full(len(words), START)
    earlier[1:] = before[:-1]
    earlier[first] = START
    return before, earlier


def scatter_sum(index: np.ndarray, grad: np.ndarray, size: int) -> np.ndarray:
    """Sums of the rows of grad by index: rows in order of index, and one sum for each run."""
    order = np.argsort(index.astype(np.uint16) if size <= 1 << 16 else index, kind="stable")
    sorted_ = index[order]
    starts = np.flatnonzero(np.concatenate(([True], sorted_[1:] != sorted_[:-1])))
    out = np.zeros((size, grad.shape[1]), grad.dtype)
    out[sorted_[starts]] = np.add.reduceat(grad.take(order, axis=0), starts, axis=0)
    return out


def noise_logs(m: Model, k: int) -> np.ndarray:
    return np.log(k * np.maximum(m.noise, 1e-12)).astype(m.bias.dtype)


def _predicted(m: Model, contexts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The vectors of each token's two context words side by side, and what they predict, with a one behind it that multiplies biases."""
    d, n = m.into.shape[1], len(contexts)
    pair = m.into.take(contexts, axis=0).reshape(n, 2 * d)
    q = np.ones((n, d + 1), m.into.dtype)
    q[:, :d] = pair @ m.mix
    return pair, q


def nce_loss(m: Model, w: np.ndarray, a: np.ndarray, b: np.ndarray, noise: np.ndarray) -> float:
    """Mean loss of a minibatch. Every token is told from all of `noise`."""
    shift = m.bias - noise_logs(m, len(noise))
    _, q = _predicted(m, np.stack([a, b], 1))
    real = np.einsum("ij,ij->i", q[:, :-1], m.out[w]) + shift[w]
    fake = q[:, :-1] @ m.out[noise].T + shift[noise]
    return float(np.logaddexp(0, -real).sum() + np.logaddexp(0, fake).sum()) / len(w)


def _sigmoid_of_negative(x: np.ndarray) -> np.ndarray:
    """1 / (1 + exp(x)), in place."""
    with np.errstate(over="ignore"):
        np.exp(x, out=x)
    x += 1
    return np.reciprocal(x, out=x)


def nce_gradients(m: Model, w: np.ndarray, a: np.ndarray, b: np.ndarray, noise: np.ndarray, log_noise: np.ndarray | None = None) -> dict[str, np.ndarray]:
    """Gradients of the loss."""
    d, v, n, kind = m.into.shape[1], len(m.bias), len(w), m.bias.dtype.type
    shift = m.bias - (noise_logs(m, len(noise)) if log_noise is None else log_noise)
    around = np.stack([a, b], 1)
    pair, q = _predicted(m, around)
    true = np.concatenate([m.out, shift[:, None]], axis=1).take(w, axis=0)
    fakes = np.concatenate([m.out[noise], shift[noise][:, None]], axis=1)
    g_real = _sigmoid_of_negative(np.einsum("ij,ij->i", q, true))
    g_real *= kind(-1 / n)
    gq, g_noise = np.empty((n, d), q.dtype), np.zeros_like(fakes)
    minus, scaled = np.ascontiguousarray(-fakes.T), fakes[:, :d] * kind(1 / n)
    for at in range(0, n, _CACHED):  # blocks whose scores stay in the cache
        rows = q[at : at + _CACHED]
        g = _sigmoid_of_negative(rows @ minus)
        np.matmul(g, scaled, out=gq[at : at + _CACHED])
        g_noise += g.T @ rows
    gq += g_real[:, None] * true[:, :d]
    out = scatter_sum(w, g_real[:, None] * q, v)
    np.add.at(out, noise, g_noise * kind(1 / n))
    into = scatter_sum(around.ravel(), (gq @ m.mix.T).reshape(2 * n, d), v)
    return {"into": into, "out": out[:, :d], "bias": out[:, d], "mix": pair.T @ gq}


def train(m: Model, w: np.ndarray, a: np.ndarray, b: np.ndarray, rng: np.random.Generator, state: dict[str, np.ndarray], noise: int = NOISE, batch: int = BATCH, rate: float = RATE) -> None:
    """One pass of minibatch steps (Adagrad, whose sums are in state) over the tokens, in place."""
    edges, log_noise = np.cumsum(m.noise), noise_logs(m, noise)
    order = rng.permutation(len(w))
    for at in range(0, len(w), batch):
        i = order[at : at + batch]
        drawn = np.minimum(np.searchsorted(edges, rng.random(noise) * edges[-1], "right"), len(edges) - 1)
        for name, g in nce_gradients(m, w[i], a[i], b[i], drawn, log_noise).items():
            seen = state.setdefault(name, np.full_like(g, 1e-6))
            seen += g * g
            g /= np.sqrt(seen)
            g *= g.dtype.type(rate)
            getattr(m, name).__isub__(g)


def _own(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def word_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(hash, n, shape) of every word of the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = text_column(batch, "text")
            for lo, hi in slices(col):
                data, offsets = flat_bytes(col, lo, hi)
                first, last, _ = token_bounds(data, offsets)
                h, at, n = np.unique(hash_runs(data, first, last).view(np.int64), return_index=True, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(n), pa.array(shapes(data, first[at], last[at]))], names=["hash", "n", "shape"])

    return docs.select(F.col(text_col).cast("string").alias("text")).where("text IS NOT NULL").mapInArrow(run, "hash long, n long, shape int").groupBy("hash").agg(F.sum("n").alias("n"), F.min("shape").alias("shape"))


def new_model(docs: DataFrame, vocabulary: int | None = None, dim: int = DIM, text_col: str = "text", seed: int = 5, least: int = LEAST) -> Model:
    """The vocabulary (words from `least` occurrences on; 16 bytes each are sent to the driver and to every worker) and noise shares from all
    documents; small random vectors.

    With a number for the vocabulary, the most frequent words are units and all others one unit without a spelling.
    """
    own = VOCABULARY - 2 - CLASSES if vocabulary is None else vocabulary - 2
    counts, path = write_shared(word_counts(docs, text_col))
    top = counts.orderBy(F.desc("n"), "hash").limit(own).toArrow()
    every = counts.agg(F.sum("n")).first()[0] or 0
    h, n = top["hash"].to_numpy(), top["n"].to_numpy().astype(np.float64)
    ids, unit_n, log_share = np.arange(len(h)) + 2, n, None
    if vocabulary is None:
        rest = counts.where(F.col("n") >= least).toArrow()
        new = ~np.isin(rest["hash"].to_numpy(), h)
        more, more_n, shape = (rest[c].to_numpy()[new] for c in ("hash", "n", "shape"))
        in_class = np.bincount(shape, more_n, CLASSES)
        log_share = np.concatenate([np.zeros(len(h)), np.log(more_n / in_class[shape])]).astype(np.float32)
        ids, unit_n, h = np.concatenate([ids, len(h) + 2 + shape]), np.concatenate([n, in_class]), np.concatenate([h, more])
    drop_shared(docs.sparkSession, path)
    order = np.argsort(h)
    share = np.concatenate([[max(1.0, every - unit_n.sum()), 0.0], unit_n]) / max(1.0, every)
    rng = np.random.default_rng(seed)
    v = len(share)
    eye = np.eye(dim, dtype=np.float32)
    bias = np.log(np.maximum(share, 1e-9)).astype(np.float32)
    return Model(h[order], ids[order].astype(np.int32), share / share.sum(), rng.normal(0, 0.1, (v, dim)).astype(np.float32), rng.normal(0, 0.1, (v, dim)).astype(np.float32), bias, np.concatenate([eye, 0.5 * eye]).astype(np.float32), None if log_share is None else log_share[order])


def training_round(docs: DataFrame, m: Model, text_col: str = "text", seed: int = 0, noise: int = NOISE, batch: int = BATCH, rate: float = RATE) -> Model:
    """Every partition trains on all its tokens from the same start; the mean of the results, by tokens.

    A model of the whole vocabulary that has no spelling yet gets one from the same pass.
    """
    spell = m.log_share is not None and m.spelling is None
    shared = docs.sparkSession.sparkContext.broadcast(pickle.dumps(m))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mine: Model = pickle.loads(shared.value)
        part = TaskContext.get().partitionId()
        rng, state, tokens = np.random.default_rng([seed, part]), {}, 0
        codes, seen = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for b in batches:
            col = text_column(b, "text")
            for lo, hi in slices(col):
                data, offsets = flat_bytes(col, lo, hi)
                first, last, rows = token_bounds(data, offsets)
                w = mine.words(hash_runs(data, first, last))
                if spell:
                    other = w == UNKNOWN
                    c, n = np.unique(spelled(data, first[other], last[other])[0], return_counts=True)
                    codes, at = np.unique(np.concatenate([codes, c]), return_inverse=True)
                    seen = np.bincount(at, np.concatenate([seen, n]), len(codes)).astype(np.int64)
                train(mine, w, *contexts(w, rows), rng, state, noise, batch, rate)
                tokens += len(w)
        for block in np.unique(codes % _SPELL_BLOCKS).tolist():
            here = codes % _SPELL_BLOCKS == block
            yield pa.RecordBatch.from_arrays([pa.array([-1 - block], pa.int32()), pa.array([0], pa.int64()), pa.array([np.stack([codes[here], seen[here]], 1).tobytes()], pa.binary())], names=["block", "tokens", "rows"])
        if tokens:
            rows = mine.arrays()
            cut = [rows[at : at + _BLOCK_ROWS].astype(np.float32).tobytes() for at in range(0, len(rows), _BLOCK_ROWS)]
            yield pa.RecordBatch.from_arrays([pa.array(range(len(cut)), pa.int32()), pa.array([tokens] * len(cut), pa.int64()), pa.array(cut, pa.binary())], names=["block", "tokens", "rows"])

    def mean(t: pa.Table) -> pa.Table:
        if t["block"][0].as_py() < 0:
            pairs = np.frombuffer(b"".join(t["rows"].to_pylist()), np.int64).reshape(-1, 2)
            c, at = np.unique(pairs[:, 0], return_inverse=True)
            return pa.table({"block": t["block"].slice(0, 1), "rows": pa.array([np.stack([c, np.bincount(at, pairs[:, 1], len(c)).astype(np.int64)], 1).tobytes()], pa.binary())})
        total, weight = 0.0, 0
        for n, rows in zip(t["tokens"].to_pylist(), t["rows"].to_pylist()):
            total = total + n * np.frombuffer(rows, np.float32).astype(np.float64)
            weight += n
        return pa.table({"block": t["block"].slice(0, 1), "rows": pa.array([(total / weight).astype(np.float32).tobytes()], pa.binary())})

    done = docs.select(F.col(text_col).cast("string").alias("text")).where("text IS NOT NULL").mapInArrow(run, "block int, tokens long, rows binary").groupBy("block").applyInArrow(mean, "block int, rows binary").collect()
    shared.unpersist()
    if spell:
        pairs = np.frombuffer(b"".join(r["rows"] for r in done if r["block"] < 0), np.int64).reshape(-1, 2)
        pairs = pairs[np.argsort(pairs[:, 0])]
        m = replace(m, spelling=Spelling(pairs[:, 0].copy(), pairs[:, 1].copy()))
    done = [r for r in done if r["block"] >= 0]
    if not done:
        return m
    return m.with_arrays(np.frombuffer(b"".join(r["rows"] for r in sorted(done, key=lambda r: r["block"])), np.float32).reshape(-1, m.into.shape[1]))


def fit(docs: DataFrame, vocabulary: int | None = None, dim: int = DIM, rounds: int = ROUNDS, text_col: str = "text", least: int = LEAST) -> Model:
    m = new_model(docs, vocabulary, dim, text_col, least=least)
    for r in range(rounds):
        m = training_round(docs, m, text_col, seed=r, rate=RATE / (r + 1))
    return m


_loaded: dict[str, tuple] = {}


def _with_tables(data: bytes) -> tuple[Model, tuple]:
    """A model and its tables, kept for the next task of this worker."""
    key = hashlib.sha256(data).hexdigest()
    if key not in _loaded:
        _loaded.clear()
        m: Model = pickle.loads(data)
        _loaded[key] = m, m.tables()
    return _loaded[key]


def score(docs: DataFrame, m: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, log_prob, mean_log_prob, unknown_share) of every row of docs under the model; natural logarithms.

    A null text gives nulls but for doc_id; a text without tokens has n_tokens 0, log_prob 0 and null means.
    Repeated rows, null ids and texts of any length are scored like others; an empty table gives an empty
    result; other columns are not looked at. unknown_share is the share of tokens that are spelled.
    """
    shared = docs.sparkSession.sparkContext.broadcast(pickle.dumps(m))
    schema = "doc_id long, n_tokens long, log_prob double, mean_log_prob double, unknown_share double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            mine, (near, far, norm) = _with_tables(shared.value)
            col, ids = text_column(batch, "text"), batch.column("doc_id")
            for lo, hi in slices(col):
                data, offsets = flat_bytes(col, lo, hi)
                first, last, rows = token_bounds(data, offsets)
                at = mine.places(hash_runs(data, first, last))
                w = np.where(at >= 0, mine.ids[at], UNKNOWN) if len(mine.ids) else np.full(len(at), UNKNOWN)
                a, b = contexts(w, rows)
                each = (near[a, w] + far[b, w] - norm[b, a]).astype(np.float64)
                other = np.flatnonzero(at < 0)
                if mine.log_share is not None and len(mine.log_share):
                    each += np.where(at >= 0, mine.log_share[at], 0)
                if mine.spelling is not None and len(other):
                    codes, begin = spelled(data, first[other], last[other])
                    each[other] += np.add.reduceat(mine.spelling.log_prob(codes), begin)
                sums = np.concatenate(([0.0], np.cumsum(each)))
                unknown = np.concatenate(([0], np.cumsum(w == UNKNOWN)))
                n = np.diff(rows)
                log_prob = sums[rows[1:]] - sums[rows[:-1]]
                null = col.slice(lo, hi - lo).is_null().to_numpy(zero_copy_only=False)
                none, some = null | (n == 0), np.maximum(n, 1)
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(lo, hi - lo), pa.array(n, mask=null), pa.array(log_prob, mask=null), pa.array(log_prob / some, mask=none), pa.array((unknown[rows[1:]] - unknown[rows[:-1]]) / some, mask=none)],
                    names=["doc_id", "n_tokens", "log_prob", "mean_log_prob", "unknown_share"],
                )

    return _own(docs, id_col, text_col).mapInArrow(run, schema)


def op8_lm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return score(docs, fit(docs))
