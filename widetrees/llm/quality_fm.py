"""Quality score of whole texts by a factorisation machine.

Three fields feed the machine: hashed distinct words, structure statistics of
the text cut into quantile bins, and metadata (the declared length against the
real one).  A document's logit is a bias, a linear term and all pairwise
interactions of its features, the latter in time linear in the features by the
identity  sum_{i<j} <v_i,v_j> x_i x_j = 1/2 sum_f ((sum_i v_if x_i)^2 - sum_i v_if^2 x_i^2).

The machine is fitted on at most ``max_labelled`` labelled documents (chosen by
a hash of the id) and sent to the tasks; its size is fixed by ``dims`` and
``rank``.  Scoring is one pass over the texts.

Edge cases: null or empty texts are scored from their (empty) statistics;
missing n_chars is a metadata value of its own, and a state (or word) that no
fitted row has adds nothing; without any usable label the score is 0.5 for every
document; repeated rows give repeated rows (in the sample, the smallest text of
an id counts); no rows give none; other columns are ignored, whatever their
names.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import FOLD, SPACE, Block, Hasher, as_batch, held_out, labelled_sample, map_batches, sigmoid, spans_of, sum_by, text_blocks

STATISTICS = ("log_words", "mean_word", "upper", "digit", "symbol", "bang", "bar", "punctuation", "non_ascii", "lines_per_word", "distinct_words", "top_word", "repeated_lines", "odd_words")
BINS = 12
META = 4

_UPPER = np.zeros(256, bool)
_UPPER[0x41:0x5B] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[0x30:0x3A] = True
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&<>^~_=\\{}[]"]] = True
_PUNCT = np.zeros(256, bool)
_PUNCT[[ord(c) for c in ".,;:?'\"()-"]] = True
_ALPHA = np.zeros(256, bool)
_ALPHA[0x41:0x5B] = _ALPHA[0x61:0x7B] = True
_ALPHA[0x80:] = True
_FEED = np.ones(256, bool)
_FEED[0x0A] = False


@dataclass(frozen=True)
class FMParams:
    dims: int = 1 << 16
    rank: int = 8
    max_labelled: int = 8000
    epochs: int = 8
    batch: int = 128
    rate: float = 0.05
    l2: float = 2e-5
    seed: int = 11


@dataclass
class Features:
    """Distinct hashed words of each text (CSR) and its statistics."""

    bounds: np.ndarray
    words: np.ndarray
    stats: np.ndarray
    meta: np.ndarray


@dataclass
class FactorMachine:
    params: FMParams
    cuts: np.ndarray
    bias: float
    linear: np.ndarray
    factors: np.ndarray
    history: list[float] = field(default_factory=list)

    def ids(self, f: Features) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """CSR of feature ids and values: words share weight one, so do the statistics."""
        p = self.params
        n, k = f.stats.shape
        width = f.bounds[1:] - f.bounds[:-1]
        extra = k + 1
        bounds = np.concatenate(([0], np.cumsum(width + extra)))
        ids, values = np.empty(bounds[-1], np.int64), np.empty(bounds[-1], np.float32)
        own = np.repeat(np.arange(n), width)
        at = np.arange(len(f.words)) - f.bounds[own] + bounds[own]
        ids[at] = f.words
        values[at] = (1.0 / np.sqrt(np.maximum(width, 1)))[own]
        bins = np.stack([np.searchsorted(self.cuts[j], f.stats[:, j], side="right") for j in range(k)], axis=1) if n else np.zeros((0, k), np.int64)
        tail = (bounds[1:] - extra)[:, None] + np.arange(extra)
        ids[tail[:, :k]] = p.dims + np.arange(k) * (BINS + 1) + bins
        ids[tail[:, k]] = p.dims + k * (BINS + 1) + f.meta
        values[tail] = 1.0 / np.sqrt(extra)
        return bounds, ids, values

    def logits(self, f: Features) -> np.ndarray:
        return self._logits(*self.ids(f))[0]

    def _logits(self, bounds, ids, values):
        vx = self.factors[ids] * values[:, None]
        sums = np.add.reduceat(vx, bounds[:-1], axis=0) if len(bounds) > 1 else np.zeros((0, self.params.rank), np.float32)
        squares = np.add.reduceat(vx * vx, bounds[:-1], axis=0) if len(bounds) > 1 else sums
        first = np.add.reduceat(self.linear[ids] * values, bounds[:-1]) if len(bounds) > 1 else np.zeros(0)
        return self.bias + first + 0.5 * (sums * sums - squares).sum(axis=1), sums


_HASH = Hasher(seed=7)


def extract(block: Block, declared: np.ndarray, dims: int) -> Features:
    """Features of a block; ``declared`` is n_chars with -1 for missing."""
    data, off = block.data, block.offsets
    n, size = len(block), off[1:] - off[:-1]
    folded = FOLD[data]
    starts, ends, first = spans_of(block, ~SPACE[data])
    sums = _HASH.prefix(folded)
    hashes = _HASH.spans(sums, starts, ends)
    count = (first[1:] - first[:-1]).astype(np.float64)
    owner = np.repeat(np.arange(n), first[1:] - first[:-1])
    key = (owner.astype(np.uint64) << np.uint64(40)) | (hashes >> np.uint64(24))
    uniq, times = np.unique(key, return_counts=True)
    who = (uniq >> np.uint64(40)).astype(np.int64)
    bounds = np.searchsorted(who, np.arange(n + 1))
    top = np.zeros(n)
    if len(times):
        some = bounds[1:] > bounds[:-1]
        top[some] = np.maximum.reduceat(times, bounds[:-1][some])
    l0, l1, lfirst = spans_of(block, _FEED[data])
    lines = _HASH.spans(sums, l0, l1)
    lown = np.repeat(np.arange(n), lfirst[1:] - lfirst[:-1]).astype(np.uint64)
    nlines = (lfirst[1:] - lfirst[:-1]).astype(np.float64)
    luniq = np.unique((lown << np.uint64(40)) | (lines >> np.uint64(24))) >> np.uint64(40)
    ldist = np.bincount(luniq.astype(np.int64), minlength=n)[:n]
    chars = np.maximum(sum_by((data & 0xC0) != 0x80, off), 1)
    words = np.maximum(count, 1)

    def share(table):
        return sum_by(table[data], off) / chars

    letters = np.zeros(len(data) + 1, np.int64)
    np.cumsum(_ALPHA[data], out=letters[1:])
    odd = (letters[ends] - letters[starts]) < 0.75 * (ends - starts) if len(starts) else np.zeros(0, bool)
    stats = np.stack([
        np.log1p(count), (size - sum_by(SPACE[data], off)) / words, share(_UPPER), share(_DIGIT), share(_SYMBOL),
        sum_by(data == 0x21, off) / chars, sum_by(data == 0x7C, off) / chars, share(_PUNCT), sum_by(data >= 0xC0, off) / chars,
        nlines / words, (bounds[1:] - bounds[:-1]) / words, top / words, 1 - ldist / np.maximum(nlines, 1), sum_by(odd, first) / words,
    ], axis=1)
    real = sum_by((data & 0xC0) != 0x80, off)
    meta = np.where(declared < 0, 0, np.where(declared == real, 1, np.where(declared < real, 2, 3)))
    return Features(bounds, (uniq & np.uint64(dims - 1)).astype(np.int64), stats, meta)


def fit(features: list[Features], y: np.ndarray, params: FMParams) -> FactorMachine:
    """Mini-batch AdaGrad on logistic loss; the epoch of least loss on a tenth of the rows wins."""
    rng = np.random.default_rng(params.seed)
    stats = np.concatenate([f.stats for f in features]) if features else np.zeros((0, len(STATISTICS)))
    k = len(STATISTICS)
    cuts = np.stack([np.quantile(stats[:, j], np.arange(1, BINS + 1) / (BINS + 1)) for j in range(k)]) if len(stats) else np.zeros((k, BINS))
    size = params.dims + k * (BINS + 1) + META
    prior = float(np.clip(y.mean(), 1e-3, 1 - 1e-3)) if len(y) else 0.5
    model = FactorMachine(params, cuts, float(np.log(prior / (1 - prior))), np.zeros(size, np.float32), rng.normal(0, 0.05, (size, params.rank)).astype(np.float32))
    if not len(y) or y.min() == y.max():
        model.factors[:] = 0
        return model
    ids_list, val_list = [], []
    for f in features:
        b, ids, values = model.ids(f)
        ids_list += np.split(ids, b[1:-1])
        val_list += np.split(values, b[1:-1])
    order = rng.permutation(len(y))
    valid, train = order[: len(y) // 10], order[len(y) // 10 :]

    def csr(rows):
        return np.concatenate(([0], np.cumsum([len(ids_list[i]) for i in rows]))), np.concatenate([ids_list[i] for i in rows]), np.concatenate([val_list[i] for i in rows])

    def loss(rows):
        z = model._logits(*csr(rows))[0]
        return float(np.mean(np.logaddexp(0, z) - y[rows] * z))

    g_lin, g_fac = np.full(size, 1e-6, np.float32), np.full((size, params.rank), 1e-6, np.float32)
    best, kept = np.inf, None
    for _ in range(params.epochs):
        rng.shuffle(train)
        for at in range(0, len(train), params.batch):
            rows = train[at : at + params.batch]
            bounds, ids, x = csr(rows)
            z, sums = model._logits(bounds, ids, x)
            err = ((sigmoid(z) - y[rows]) / len(rows)).astype(np.float32)
            own = np.repeat(np.arange(len(rows)), bounds[1:] - bounds[:-1])
            uniq, inverse = np.unique(ids, return_inverse=True)
            ex = err[own] * x
            grad = np.bincount(inverse, ex, len(uniq)).astype(np.float32) + params.l2 * model.linear[uniq]
            per = ex[:, None] * (sums[own] - model.factors[ids] * x[:, None])
            grad_f = np.stack([np.bincount(inverse, per[:, j], len(uniq)) for j in range(params.rank)], axis=1).astype(np.float32) + params.l2 * model.factors[uniq]
            g_lin[uniq] += grad * grad
            g_fac[uniq] += grad_f * grad_f
            model.linear[uniq] -= params.rate * 4 * grad / np.sqrt(g_lin[uniq])
            model.factors[uniq] -= params.rate * grad_f / np.sqrt(g_fac[uniq])
            model.bias -= params.rate * float(err.sum())
        now = loss(valid if len(valid) >= 20 else train)
        model.history.append(now)
        if now < best:
            best, kept = now, (model.bias, model.linear.copy(), model.factors.copy())
    model.bias, model.linear, model.factors = kept
    # Features that no fitted row has keep no random factors.
    unseen = np.ones(size, bool)
    unseen[np.concatenate([ids_list[i] for i in train])] = False
    model.factors[unseen] = 0
    return model


def _kernel_columns(docs: DataFrame) -> DataFrame:
    chars = "coalesce(cast(n_chars as bigint), -1)" if "n_chars" in docs.columns else "-1L"
    return docs.selectExpr("cast(doc_id as bigint) doc_id", "text", f"{chars} n_chars", *(["y"] if "y" in docs.columns else []))


def train(docs: DataFrame, labels: DataFrame, params: FMParams = FMParams()) -> FactorMachine:
    """Fit on labelled rows that are not held out (crc32 of the id modulo 4 is 2)."""
    target = labels.select("doc_id", F.col("quality").cast("double").alias("y")).where(~held_out(4, 2))
    sample = labelled_sample(docs, target, params.max_labelled, *(["n_chars"] if "n_chars" in docs.columns else []))
    schema = pa.schema([("y", pa.float64()), ("bounds", pa.list_(pa.int64())), ("words", pa.list_(pa.int32())), ("stats", pa.list_(pa.float64())), ("meta", pa.list_(pa.int64()))])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        n, y = batch.column(2).to_numpy(), batch.column(3).to_numpy(zero_copy_only=False)
        cols: dict[str, list] = {c: [] for c in schema.names}
        for block in text_blocks(batch.column(1)):
            f = extract(block, n[block.first : block.first + len(block)], params.dims)
            for i in range(len(block)):
                cols["y"].append(float(y[block.first + i]))
                cols["bounds"].append([f.bounds[i + 1] - f.bounds[i]])
                cols["words"].append(f.words[f.bounds[i] : f.bounds[i + 1]])
                cols["stats"].append(f.stats[i])
                cols["meta"].append([f.meta[i]])
        return as_batch(cols, schema)

    rows = map_batches(_kernel_columns(sample.orderBy("doc_id")), kernel, "y double, bounds array<long>, words array<int>, stats array<double>, meta array<long>").toArrow()
    y = rows.column("y").to_numpy()
    flat = lambda c: rows.column(c).combine_chunks().flatten().to_numpy()
    features = [Features(np.concatenate(([0], np.cumsum(flat("bounds")))), flat("words").astype(np.int64), flat("stats").reshape(len(y), -1), flat("meta"))] if len(y) else []
    return fit(features, (y > 0.5).astype(np.float64), params)


def score(docs: DataFrame, model: FactorMachine, threshold: float = 0.7) -> DataFrame:
    """doc_id, held_out, score and predicted for every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        fm, n = sent.value, batch.column(2).to_numpy()
        parts = [sigmoid(fm.logits(extract(b, n[b.first : b.first + len(b)], fm.params.dims))) for b in text_blocks(batch.column(1))]
        return as_batch({"doc_id": batch.column(0), "score": np.concatenate(parts).astype(np.float64) if parts else []}, schema)

    scored = map_batches(_kernel_columns(docs), kernel, "doc_id long, score double")
    return scored.select("doc_id", held_out(4, 2).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def quality_scores(docs: DataFrame, labels: DataFrame, params: FMParams = FMParams()) -> DataFrame:
    return score(docs, train(docs, labels, params))
