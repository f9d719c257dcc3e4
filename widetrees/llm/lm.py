"""Language-model scores by deleted interpolation of word n-grams.

P(w|h) mixes a uniform, a unigram and a bigram maximum-likelihood estimate; the
mixture weights depend on the frequency bucket (power of two) of the context h
and are learned by expectation-maximisation on deleted counts: each training
token is predicted from counts that leave its own document out.

Counts cover every training token and are exact up to hashing: ``unigram_bits``
for words, and for bigrams 20 bits more than the number of tokens needs, in
whole bytes, so a bigram meets another one with a chance of about a millionth.
They are exchanged in packed form:

1. texts become *bundles* (some thousand documents): a sorted vocabulary of
   hashes with local counts and the token sequence as ranks by local count,
   checkpointed once;
2. a bundle's distinct n-grams, cut by hash range, travel as delta-coded blocks
   with their local counts; some hundred bundles of a group merge range by range,
   and the merged blocks, cut finer, merge again across groups until one group is
   left;
3. the owner of a finest range adds its blocks up and answers every block with the
   totals, in the block's own order, so answers carry no keys; answers go back down
   the way the blocks came;
4. bundles meet their answers twice: once for the EM statistics (a histogram of
   quantised estimates), once to score.

With ``radix`` sources to a group and as many cuts to a block, a level exchanges
``radix`` rows for each bundle, so rows and bytes grow in proportion to the corpus
(times the number of levels, its logarithm), and a task holds no more n-grams than
a bundle has.  Frequent words meet as one count per bundle.

Edge cases: a null text counts as empty; an empty text is one end token; without
training rows the counts are zero and the model is uniform; no rows give none;
repeated rows and ids give repeated rows, each counted; nothing depends on ties;
columns other than doc_id and text are ignored, whatever their names; a text of
any length stays in one bundle.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import FOLD, SPACE, Block, Hasher, as_batch, cut_lineage, held_out, mix, spans_of, text_blocks, tidy

END = np.uint64(0x7F4A7C159E3779B9)
BEGIN = np.uint64(0xC2B2AE3D27D4EB4F)
CONTEXT_BUCKETS = 34
_Q2, _Q1 = 64, 128


@dataclass(frozen=True)
class LMParams:
    bundle_bytes: int = 8 << 20
    radix: int = 256
    unigram_bits: int = 56
    bigram_bits: int | None = None
    rounds: int = 60
    pseudo: float = 20.0


def pack(values: np.ndarray) -> bytes:
    """Unsigned integers as zstd-compressed byte planes."""
    v = np.ascontiguousarray(values, np.uint64)
    planes = v.view(np.uint8).reshape(-1, 8).T
    top = int(v.max()).bit_length() + 7 >> 3 if len(v) else 0
    return len(v).to_bytes(8, "little") + bytes([top]) + zstandard.ZstdCompressor(level=1).compress(planes[:top].tobytes())


def unpack(raw: bytes) -> np.ndarray:
    n, top = int.from_bytes(raw[:8], "little"), raw[8]
    out = np.zeros((n, 8), np.uint8)
    if n and top:
        out[:, :top] = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw[9:], max_output_size=n * top), np.uint8).reshape(top, n).T
    return out.view(np.uint64).reshape(n)


def pack_sorted(values: np.ndarray) -> bytes:
    return pack(np.diff(values, prepend=np.uint64(0)))


def unpack_sorted(raw: bytes) -> np.ndarray:
    return np.cumsum(unpack(raw), dtype=np.uint64)


_HASH = Hasher(seed=61)


@dataclass
class Bundle:
    """Some documents as token indices: ``tokens`` of all documents end to end, ends included."""

    doc_ids: list
    held: np.ndarray
    first: np.ndarray
    vocabulary: np.ndarray
    tokens: np.ndarray

    def grams(self, bits: int) -> Grams:
        """Distinct unigrams and bigrams with training counts, and each token's place among them."""
        h = self.vocabulary[self.tokens]
        before = np.empty_like(h)
        before[1:] = h[:-1]
        before[self.first[:-1]] = BEGIN
        pair = mix(before * np.uint64(0x9FB21C651E98DF25) + h) >> np.uint64(64 - bits)
        train = np.repeat(~self.held, self.first[1:] - self.first[:-1])
        bigrams, place = np.unique(pair, return_inverse=True)
        uni = np.bincount(self.tokens[train], minlength=len(self.vocabulary))
        return Grams(self.vocabulary, uni, bigrams, np.bincount(place[train], minlength=len(bigrams)), place, train)


@dataclass
class Grams:
    unigrams: np.ndarray
    uni_count: np.ndarray
    bigrams: np.ndarray
    bi_count: np.ndarray
    place: np.ndarray
    train: np.ndarray


_BUNDLE = pa.schema([("bundle", pa.int64()), ("n_tokens", pa.int64()), ("n_train", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("held", pa.binary()), ("lengths", pa.binary()), ("vocabulary", pa.binary()), ("local", pa.binary()), ("tokens", pa.binary())])
_BUNDLE_DDL = "bundle long, n_tokens long, n_train long, doc_ids array<long>, held binary, lengths binary, vocabulary binary, local binary, tokens binary"


def _words(block: Block, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and each text's number of tokens (its end included)."""
    words, lengths = [], []
    for part in block.parts():
        data = FOLD[part.data]
        starts, ends, first = spans_of(part, ~SPACE[data])
        words.append(_HASH.spans(_HASH.prefix(data), starts, ends) >> np.uint64(64 - bits))
        lengths.append(first[1:] - first[:-1] + 1)
    return np.concatenate(words), np.concatenate(lengths)


def bundles(docs: DataFrame, params: LMParams) -> DataFrame:
    """Documents as bundles of bounded text size, checkpointed."""

    def run(batches):
        part, k = TaskContext.get().partitionId(), 0
        for batch in batches:
            held = batch.column(2).to_numpy(zero_copy_only=False)
            for block in text_blocks(batch.column(1), params.bundle_bytes):
                words, lengths = _words(block, params.unigram_bits)
                bounds = np.concatenate(([0], np.cumsum(lengths)))
                tokens = np.full(bounds[-1], END >> np.uint64(64 - params.unigram_bits), np.uint64)
                inside = np.ones(len(tokens), bool)
                inside[bounds[1:] - 1] = False
                tokens[inside] = words
                vocabulary, place, local = np.unique(tokens, return_inverse=True, return_counts=True)
                rank = np.empty(len(local), np.int64)
                rank[_by_count(local)] = np.arange(len(local))
                at = slice(block.first, block.first + len(block))
                yield as_batch({
                    "bundle": [(part << 32) | k], "n_tokens": [len(tokens)], "n_train": [int((~held[at].astype(bool)).sum())], "doc_ids": [batch.column(0)[at].to_pylist()], "held": [held[at].astype(np.uint8).tobytes()],
                    "lengths": [pack(lengths)], "vocabulary": [pack_sorted(vocabulary)], "local": [pack(local)], "tokens": [pack(rank[place])],
                }, _BUNDLE)
                k += 1

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", held_out(7, 2).alias("held"))
    return cut_lineage(source.mapInArrow(tidy(run), _BUNDLE_DDL))


def _by_count(local: np.ndarray) -> np.ndarray:
    """Vocabulary places from the most to the least frequent: small ranks pack well."""
    return np.argsort(-local.astype(np.int64), kind="stable")


def _opened(row: dict) -> Bundle:
    lengths = unpack(row["lengths"]).astype(np.int64)
    tokens = _by_count(unpack(row["local"]))[unpack(row["tokens"]).astype(np.int64)]
    return Bundle(row["doc_ids"], np.frombuffer(row["held"], np.uint8).astype(bool), np.concatenate(([0], np.cumsum(lengths))), unpack_sorted(row["vocabulary"]), tokens)


def _cuts(values: np.ndarray, bits: int, ranges: int, first: int, n: int) -> np.ndarray:
    """Bounds of ``n`` consecutive hash ranges from the ``first`` of ``ranges``, in a sorted array of ``bits``-bit values that lie in them."""
    edges = (np.arange(1, n, dtype=np.uint64) + np.uint64(first)) << np.uint64(bits - ranges.bit_length() + 1) if n > 1 else np.zeros(0, np.uint64)
    return np.concatenate(([0], np.searchsorted(values, edges), [len(values)]))


# A block: who sent it (its own range: ``up``), the group it merges in, its finer range, keys and counts.
_BLOCK = pa.schema([*[(c, pa.int64()) for c in ("source", "up", "team", "part")], *[(c, pa.binary()) for c in ("u", "uc", "b", "bc")]])
_BLOCK_DDL = "source long, up long, team long, part long, u binary, uc binary, b binary, bc binary"
_ANSWER = pa.schema([*[(c, pa.int64()) for c in ("source", "up", "part")], ("u", pa.binary()), ("b", pa.binary()), ("v", pa.int64()), ("n", pa.int64())])
_ANSWER_DDL = "source long, up long, part long, u binary, b binary, v long, n long"


@dataclass(frozen=True)
class Exchange:
    """How blocks merge: ``radix`` (a power of two) sources to a team and cuts to a block, on ``levels`` levels."""

    sources: int
    radix: int
    levels: int

    @classmethod
    def plan(cls, bundles: int, most: int) -> Exchange:
        levels = 1
        while most**levels < bundles:
            levels += 1
        radix = 1
        while radix**levels < bundles:
            radix *= 2
        return cls(bundles, radix, levels)

    def team(self, level: int, source: int) -> int:
        """The team of a source; bundles are dealt to the first level's teams by a hash of their number."""
        if level == self.levels:
            return 0
        return int(mix(np.array([source], np.uint64))[0]) % -(-self.sources // self.radix) if level == 1 else source // self.radix


def _cut_block(x: Exchange, params: LMParams, level: int, source: int, up: int, u, uc, b, bc) -> list[tuple]:
    """A block of range ``up`` cut into the ranges of ``level``."""
    out, first, ranges = [], up * x.radix, x.radix**level
    ub, bb = (_cuts(v, bits, ranges, first, x.radix) for v, bits in ((u, params.unigram_bits), (b, params.bigram_bits)))
    for p in range(x.radix):
        (i, j), (k, m) = ub[p : p + 2], bb[p : p + 2]
        if j > i or m > k:
            out.append((source, up, x.team(level, source), first + p, pack_sorted(u[i:j]), pack(uc[i:j]), pack_sorted(b[k:m]), pack(bc[k:m])))
    return out


def _merged(keys: list[bytes], local: list[bytes]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Distinct keys of some blocks, their summed counts, and each block's places among them."""
    parts = [unpack_sorted(k) for k in keys]
    every, place = np.unique(np.concatenate(parts), return_inverse=True)
    sums = np.bincount(place, np.concatenate([unpack(c) for c in local]).astype(np.float64), len(every)).astype(np.int64)
    return every, sums, np.split(place, np.cumsum([len(p) for p in parts])[:-1])


def _answers(rows: dict[str, list], uni: list[np.ndarray], bi: list[np.ndarray], v: int = 0, n: int = 0) -> pa.Table:
    first = lambda x: [int(x)] + [0] * (len(uni) - 1)
    return pa.table({"source": rows["source"], "up": rows["up"], "part": rows["part"], "u": [pack(t) for t in uni], "b": [pack(t) for t in bi], "v": first(v), "n": first(n)}, schema=_ANSWER)


def counts(packed: DataFrame, params: LMParams, x: Exchange) -> tuple[DataFrame, DataFrame]:
    """Answers (bundle, part, totals of its unigrams and bigrams in that hash range), and (v, n) whose sums are corpus totals; checkpointed."""

    def blocks_of(rows: list[tuple]) -> dict[str, list]:
        return {c: [r[i] for r in rows] for i, c in enumerate(_BLOCK.names)}

    def cut(batches):
        for batch in batches:
            for row in batch.to_pylist():
                g = _opened(row).grams(params.bigram_bits)
                yield as_batch(blocks_of(_cut_block(x, params, 1, row["bundle"], 0, g.unigrams, g.uni_count, g.bigrams, g.bi_count)), _BLOCK)

    def climb(level: int):
        def merge(table: pa.Table) -> pa.Table:
            rows = table.to_pydict()
            u, uc, _ = _merged(rows["u"], rows["uc"])
            b, bc, _ = _merged(rows["b"], rows["bc"])
            return pa.table(blocks_of(_cut_block(x, params, level + 1, rows["team"][0], rows["part"][0], u, uc, b, bc)), schema=_BLOCK)

        return merge

    def add_up(table: pa.Table) -> pa.Table:
        rows = table.to_pydict()
        _, su, pu = _merged(rows["u"], rows["uc"])
        _, sb, pb = _merged(rows["b"], rows["bc"])
        return _answers(rows, [su[p] for p in pu], [sb[p] for p in pb], (su > 0).sum(), su.sum())

    def descend(blocks: pa.Table, above: pa.Table) -> pa.Table:
        rows, t = blocks.to_pydict(), _totals(above)
        places = (_merged(rows[k], rows[c])[2] for k, c in (("u", "uc"), ("b", "bc")))
        return _answers(rows, *([total[p].astype(np.int64) for p in place] for total, place in zip((t.uni, t.bi), places)))

    levels = [packed.mapInArrow(tidy(cut), _BLOCK_DDL)]
    for level in range(1, x.levels):
        levels[-1] = cut_lineage(levels[-1])
        levels.append(levels[-1].groupBy("team", "part").applyInArrow(climb(level), _BLOCK_DDL))
    found = cut_lineage(levels.pop().groupBy("part").applyInArrow(add_up, _ANSWER_DDL))
    totals = found.select("v", "n")
    while levels:
        below = levels.pop()
        above = found.select("source", "up", "part", "u", "b").groupBy("source", "up")
        found = cut_lineage(below.groupBy("team", "part").cogroup(above).applyInArrow(descend, _ANSWER_DDL))
    return found.select(F.col("source").alias("bundle"), "part", "u", "b"), totals


@dataclass
class Totals:
    """Corpus counts of a bundle's n-grams."""

    uni: np.ndarray
    bi: np.ndarray


def _totals(answers: pa.Table) -> Totals:
    rows = sorted(zip(answers.column("part").to_pylist(), answers.column("u").to_pylist(), answers.column("b").to_pylist()))
    cat = lambda k: np.concatenate([unpack(r[k]) for r in rows]).astype(np.float64)
    return Totals(cat(1), cat(2))


def context_bucket(c: np.ndarray) -> np.ndarray:
    """0 for an unseen context, else one more than the exponent of its count's power of two."""
    return np.where(c > 0, 1 + np.minimum(np.floor(np.log2(np.maximum(c, 1))), CONTEXT_BUCKETS - 2), 0).astype(np.int64)


def _estimates(bundle: Bundle, g: Grams, t: Totals, end_total: float, n_total: float, deleted: bool):
    """Context count, bigram and unigram estimates of every token."""
    uni, bi = t.uni[bundle.tokens], t.bi[g.place]
    starts = bundle.first[:-1]
    context = np.empty(len(uni))
    context[1:] = uni[:-1]
    context[starts] = end_total
    n = np.full(len(uni), n_total)
    if deleted:
        # Take out what the token's own document adds to each count.
        own = np.repeat(np.arange(len(starts)), bundle.first[1:] - starts)
        mine = _own_counts(own, bundle.tokens)
        uni = uni - mine
        bi = bi - _own_counts(own, g.place)
        less = np.empty(len(uni))
        less[1:] = mine[:-1]
        less[starts] = 1
        context = context - less
        n = n - (bundle.first[1:] - starts)[own]
    return context, np.divide(bi, context, out=np.zeros(len(bi)), where=context > 0), np.divide(uni, n, out=np.zeros(len(uni)), where=n > 0)


def _own_counts(own: np.ndarray, ids: np.ndarray) -> np.ndarray:
    _, place, count = np.unique((own.astype(np.uint64) << np.uint64(32)) | ids.astype(np.uint64), return_inverse=True, return_counts=True)
    return count[place].astype(np.float64)


def _level(p: np.ndarray, per_octave: float, top: int) -> np.ndarray:
    return np.where(p > 0, np.clip(1 + np.round(-per_octave * np.log2(np.maximum(p, 1e-300))), 1, top - 1), 0).astype(np.int64)


def learn_weights(cells: np.ndarray, count: np.ndarray, vocabulary: int, params: LMParams) -> np.ndarray:
    """EM over quantised deleted estimates: weights [context bucket, (uniform, unigram, bigram)]."""
    b, q2, q1 = cells // (_Q2 * _Q1), cells // _Q1 % _Q2, cells % _Q1
    p = np.stack([np.full(len(cells), 1.0 / (vocabulary + 1)), np.where(q1 > 0, 2.0 ** (-(q1 - 1) / 4.0), 0), np.where(q2 > 0, 2.0 ** (-(q2 - 1) / 2.0), 0)], axis=1)
    w = np.full((CONTEXT_BUCKETS, 3), 1 / 3)
    w[0] = (0.5, 0.5, 0)
    if not len(cells):
        w[:] = (1, 0, 0)
        return w
    pooled = np.full(3, 1 / 3)
    for _ in range(params.rounds):
        joint = w[b] * p
        share = joint / np.maximum(joint.sum(axis=1, keepdims=True), 1e-300) * count[:, None]
        got = np.stack([np.bincount(b, share[:, k], CONTEXT_BUCKETS) for k in range(3)], axis=1)
        pooled = got.sum(axis=0) / max(got.sum(), 1e-300)
        # Sparse buckets lean on the pooled weights.
        w = got + params.pseudo * pooled
        w[0, 2] = 0
        w /= w.sum(axis=1, keepdims=True)
    return w


@dataclass
class Interpolated:
    n: int
    v: int
    end_total: float
    weights: np.ndarray


def _answered(packed: DataFrame, answers: DataFrame, function, ddl: str) -> DataFrame:
    return packed.groupBy("bundle").cogroup(answers.select("bundle", "part", "u", "b").groupBy("bundle")).applyInArrow(function, ddl)


def learn(packed: DataFrame, answers: DataFrame, totals: DataFrame, params: LMParams) -> Interpolated:
    v, n = totals.agg(F.sum("v"), F.sum("n")).first()
    v, n = int(v or 0), int(n or 0)
    ends = int(packed.agg(F.sum("n_train")).first()[0] or 0)

    def cells(left: pa.Table, right: pa.Table) -> pa.Table:
        bundle, t = _opened(left.to_pylist()[0]), _totals(right)
        g = bundle.grams(params.bigram_bits)
        context, p2, p1 = _estimates(bundle, g, t, ends, n, deleted=True)
        key = (context_bucket(context) * _Q2 + _level(p2, 2, _Q2)) * _Q1 + _level(p1, 4, _Q1)
        ids, count = np.unique(key[g.train], return_counts=True)
        return pa.table({"cell": ids, "n": count}, schema=pa.schema([("cell", pa.int64()), ("n", pa.int64())]))

    got = _answered(packed, answers, cells, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    return Interpolated(n, v, float(ends), learn_weights(got.column("cell").to_numpy(), got.column("n").to_numpy().astype(np.float64), v, params))


_SCORE_DDL = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
_SCORE = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])


def score(packed: DataFrame, answers: DataFrame, model: Interpolated, params: LMParams) -> DataFrame:
    def scores(left: pa.Table, right: pa.Table) -> pa.Table:
        bundle, t = _opened(left.to_pylist()[0]), _totals(right)
        g = bundle.grams(params.bigram_bits)
        context, p2, p1 = _estimates(bundle, g, t, model.end_total, model.n, deleted=False)
        w = model.weights[context_bucket(context)]
        p = w[:, 0] / (model.v + 1) + w[:, 1] * p1 + w[:, 2] * p2
        uni = t.uni[bundle.tokens]
        base = np.log10((uni + 1) / (model.n + model.v + 1))
        at = bundle.first[:-1]
        total = lambda x: np.add.reduceat(x, at)
        return pa.table({
            "doc_id": pa.array(bundle.doc_ids, pa.int64()), "held_out": bundle.held, "n_tokens": bundle.first[1:] - at, "n_known": total((uni > 0).astype(np.int64)),
            "train_tokens": np.full(len(at), model.n), "base_score": total(base), "score": total(np.log10(np.maximum(p, 1e-300))),
        }, schema=_SCORE)

    return _answered(packed, answers, scores, _SCORE_DDL)


def lm_scores(docs: DataFrame, params: LMParams = LMParams()) -> DataFrame:
    """Base and interpolated log10 probabilities of every text."""
    packed = bundles(docs, params)
    n, tokens = packed.agg(F.count(F.lit(1)), F.sum("n_tokens")).first()
    tokens = tokens or 0
    params = replace(params, bigram_bits=params.bigram_bits or min(64, -(-(20 + int(tokens).bit_length()) // 8) * 8))
    answers, totals = counts(packed, params, Exchange.plan(max(1, n), params.radix))
    return score(packed, answers, learn(packed, answers, totals, params), params)
