"""Language of texts: script ranges, per-word scores, Viterbi over words.

Training estimates hashed character n-gram and whole-word log-probabilities per
language.  A word's letters name its script; only languages that were seen in
that script compete for it.  A document's words then form a chain: staying in
a language is free, a switch costs ``switch`` nats, and the best path cuts
mixed text into spans.  The predicted language holds most characters on the
path, the score is its share of them, damped by the margin of its evidence.

A path of one language is provably best when no other language beats it by more
than ``switch`` nats on any stretch of words (a chain with m other stretches
pays at least m switches), which vectorised prefix sums decide; only the
documents that fail this test are decoded word by word.

Edge cases: a null text or one without a letter is `und` with score 0; a text
whose scripts no learned language uses gets the most frequent language with
score 0; without training rows every text is `und`; of languages that hold equally
many characters the first in alphabetical order is predicted; repeated rows and
ids give repeated rows; no rows give none; columns other than doc_id, text and (to
learn) lang are ignored, whatever their names; any length of text is decoded whole.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import FOLD, Block, Hasher, as_batch, bounded_ids, held_out, map_batches, mix, spans_of, text_blocks

UNKNOWN = "und"

#: First code point of each script range of interest and its name (fixed values).
SCRIPT_RANGES = (
    (0x0041, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "armenian"), (0x0590, "hebrew"), (0x0600, "arabic"),
    (0x0900, "devanagari"), (0x0980, "indic"), (0x0E00, "thai"), (0x0E80, "other"), (0x10A0, "georgian"), (0x1100, "hangul"), (0x1200, "other"),
    (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x3040, "kana"), (0x3100, "han"), (0xAC00, "hangul"), (0xD7B0, "other"),
    (0xF900, "han"), (0xFB00, "other"), (0x20000, "han"), (0x30000, "other"),
)
SCRIPTS = tuple(dict.fromkeys(name for _, name in SCRIPT_RANGES))
_STARTS = np.array([c for c, _ in SCRIPT_RANGES])
_SCRIPT = np.array([SCRIPTS.index(name) for _, name in SCRIPT_RANGES])


@dataclass(frozen=True)
class LangParams:
    max_documents: int = 6000
    grams: tuple[int, ...] = (2, 3)
    gram_bits: int = 16
    word_bits: int = 17
    switch: float = 9.0
    clip: float = 4.0
    alpha: float = 0.3
    min_share: float = 0.001


@dataclass
class LangModel:
    params: LangParams
    langs: list[str]
    prior: np.ndarray
    table: np.ndarray  # [n-gram kind, bucket, language] log-probabilities, centred
    allowed: np.ndarray  # [script, language]


_HASH = Hasher(seed=19)
#: Bytes that belong to words: ASCII letters, and all of multi-byte characters.
_WORD = np.zeros(256, bool)
_WORD[0x61:0x7B] = _WORD[0x41:0x5B] = True
_WORD[0x80:] = True


@dataclass
class Words:
    first: np.ndarray
    chars: np.ndarray
    script: np.ndarray
    buckets: list[tuple[np.ndarray, np.ndarray]]  # (bounds per word, bucket ids) by kind


def extract(block: Block, params: LangParams) -> Words:
    """Words of a block with script, length in characters and hashed n-grams."""
    data = FOLD[block.data]
    starts, ends, first = spans_of(block, _WORD[data])
    lead = (data & 0xC0) != 0x80
    at = np.zeros(len(data) + 1, np.int64)
    np.cumsum(lead, out=at[1:])
    chars = at[ends] - at[starts]
    script = np.zeros(len(starts), np.int64)
    wide = np.flatnonzero(data[np.minimum(starts, max(len(data) - 1, 0))] >= 0xC4) if len(starts) else np.zeros(0, np.int64)
    if len(wide):
        script[wide] = [_first_script(data[starts[i] : ends[i]]) for i in wide]
    sums = _HASH.prefix(data)
    kinds = []
    whole = _HASH.spans(sums, starts, ends) >> np.uint64(64 - params.word_bits)
    kinds.append((np.arange(len(starts) + 1), whole.astype(np.int64)))
    pos = np.concatenate((np.flatnonzero(lead), [len(data)]))  # byte of each character
    for g in params.grams:
        # n-grams over the characters of a word with one blank on either side
        width = chars + 3 - g
        width = np.maximum(width, 0)
        bounds = np.concatenate(([0], np.cumsum(width)))
        own = np.repeat(np.arange(len(starts)), width)
        k = np.arange(bounds[-1]) - bounds[own]
        c0, n = at[starts][own], chars[own]
        a, b = np.maximum(k - 1, 0), np.minimum(k - 1 + g, n)
        h = _HASH.spans(sums, pos[c0 + a], pos[c0 + b])
        edge = (k == 0).astype(np.uint64) + np.uint64(2) * (k - 1 + g > n).astype(np.uint64)
        kinds.append((bounds, (mix(h + edge) >> np.uint64(64 - params.gram_bits)).astype(np.int64)))
    return Words(first, chars, script, kinds)


def _first_script(raw: np.ndarray) -> int:
    for c in raw.tobytes().decode("utf-8", "replace"):
        if c.isalpha():
            return int(_SCRIPT[max(np.searchsorted(_STARTS, ord(c), side="right") - 1, 0)])
    return SCRIPTS.index("other")


def word_scores(words: Words, model: LangModel) -> np.ndarray:
    """Log-likelihood of each word in each language, centred on the best; disallowed languages lose by ``clip``."""
    p = model.params
    s = np.zeros((len(words.chars), len(model.langs)), np.float32)
    for kind, (bounds, ids) in enumerate(words.buckets):
        if kind == 0:
            s += model.table[0][ids] * 0.5
        elif len(ids):
            part = model.table[kind][ids]
            some = bounds[1:] > bounds[:-1]
            s[some] += np.add.reduceat(part, bounds[:-1][some], axis=0) / len(p.grams)
    ok = model.allowed[words.script]
    none = ~ok.any(axis=1)
    s = np.where(ok, s, s.min(initial=0) - p.clip)
    s[none] = 0
    return np.maximum(s - s.max(axis=1, keepdims=True, initial=-np.inf), -p.clip) if len(s) else s


def best_paths(s: np.ndarray, first: np.ndarray, switch: float) -> tuple[np.ndarray, np.ndarray]:
    """Language index of every word on its document's best path, and per document the total of each language."""
    n, k = len(first) - 1, s.shape[1]
    sums = np.zeros((len(s) + 1, k))
    np.cumsum(s, axis=0, out=sums[1:])
    totals = sums[first[1:]] - sums[first[:-1]]
    top = totals.argmax(axis=1) if n else np.zeros(0, np.int64)
    width = first[1:] - first[:-1]
    own = np.repeat(np.arange(n), width)
    path = top[own]
    doubtful = np.zeros(n, bool)
    if len(s):
        # Best stretch of any rival: prefix sum minus the least earlier prefix sum of the same document.
        lift = np.arange(n) * (2.0 * (np.abs(s).sum() + 1.0)) if n else np.zeros(0)
        base = np.take_along_axis(sums[:-1], path[:, None], 1)[:, 0]
        later = np.take_along_axis(sums[1:], path[:, None], 1)[:, 0]
        for j in range(k):
            before = sums[:-1, j] - base
            # Documents are lowered one below the other, so a running minimum never looks back across them.
            low = np.minimum.accumulate(before - lift[own]) + lift[own]
            gain = (sums[1:, j] - later) - low
            some = width > 0
            most = np.zeros(n)
            most[some] = np.maximum.reduceat(gain, first[:-1][some])
            doubtful |= most > switch
    for d in np.flatnonzero(doubtful):
        path[first[d] : first[d + 1]] = viterbi(s[first[d] : first[d + 1]], switch)
    return path, totals


def viterbi(s: np.ndarray, switch: float) -> np.ndarray:
    """Best language per word when each switch costs ``switch``."""
    n, k = s.shape
    came = np.empty((n, k), np.int16)
    now = s[0].astype(np.float64).tolist()
    stay = list(range(k))
    rows = s.tolist()
    for t in range(1, n):
        best = max(stay, key=now.__getitem__)
        jump = now[best] - switch
        row, here = rows[t], []
        back = [best] * k
        for j in stay:
            if now[j] >= jump:
                back[j] = j
                here.append(now[j] + row[j])
            else:
                here.append(jump + row[j])
        came[t], now = back, here
    path = np.empty(n, np.int64)
    path[-1] = max(stay, key=now.__getitem__)
    for t in range(n - 1, 0, -1):
        path[t - 1] = came[t, path[t]]
    return path


def train(docs: DataFrame, params: LangParams = LangParams()) -> LangModel:
    """Learn from at most ``max_documents`` documents with a language that are not held out."""
    usable = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(4, 2)).select("doc_id", "lang", "text")
    ids = bounded_ids(usable.select("doc_id"), params.max_documents)
    sample = usable.join(F.broadcast(ids), "doc_id", "left_semi")
    schema = pa.schema([("lang", pa.string()), ("kind", pa.int32()), ("bucket", pa.int64()), ("n", pa.float64())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        names = np.array(batch.column(0).to_pylist(), dtype=object)
        found: dict[str, list] = {c: [] for c in schema.names}
        for block in text_blocks(batch.column(1)):
            words = extract(block, params)
            lang = names[block.first : block.first + len(block)]
            word_doc = np.repeat(np.arange(len(block)), words.first[1:] - words.first[:-1])
            for name in set(lang.tolist()):
                mine = (lang == name)[word_doc]
                for kind, (bounds, b) in enumerate([*words.buckets, (np.arange(len(word_doc) + 1), words.script)]):
                    ids, n = np.unique(b[np.repeat(mine, bounds[1:] - bounds[:-1])], return_counts=True)
                    found["lang"] += [name] * len(ids)
                    found["kind"] += [kind] * len(ids)
                    found["bucket"].append(ids)
                    found["n"].append(n.astype(np.float64))
        cat = lambda x: np.concatenate(x) if x else []
        return as_batch({"lang": found["lang"], "kind": found["kind"], "bucket": cat(found["bucket"]), "n": cat(found["n"])}, schema)

    counted = map_batches(sample.select("lang", "text"), kernel, "lang string, kind int, bucket long, n double")
    rows = counted.groupBy("lang", "kind", "bucket").agg(F.sum("n").alias("n")).toArrow()
    langs = sorted(set(rows.column("lang").to_pylist()))
    lang = np.array([langs.index(x) for x in rows.column("lang").to_pylist()], np.int64)
    kind, bucket, n = (rows.column(c).to_numpy() for c in ("kind", "bucket", "n"))
    sizes = [1 << params.word_bits, *[1 << params.gram_bits] * len(params.grams)]
    table = []
    for k, size in enumerate(sizes):
        c = np.zeros((size, len(langs)), np.float64)
        mine = kind == k
        c[bucket[mine], lang[mine]] = n[mine]
        if not langs:
            table.append(c.astype(np.float32))
            continue
        logp = np.log(c + params.alpha) - np.log(c.sum(axis=0, keepdims=True) + params.alpha * size)
        table.append(np.clip(logp - logp.mean(axis=1, keepdims=True), -params.clip, params.clip).astype(np.float32))
    script = np.zeros((len(SCRIPTS), len(langs)))
    mine = kind == len(sizes)
    script[bucket[mine], lang[mine]] = n[mine]
    share = script / np.maximum(script.sum(axis=0, keepdims=True), 1)
    prior = script.sum(axis=0) / max(script.sum(), 1)
    return LangModel(params, langs, prior, table, share >= params.min_share)


def predict_block(block: Block, model: LangModel) -> tuple[list[str], np.ndarray, np.ndarray, list[list[tuple[str, int, int]]]]:
    """Language, score, number of spans and the spans (language, first word, one past last) of each text."""
    words = extract(block, model.params)
    n, k = len(block), len(model.langs)
    langs, score, count, spans = [UNKNOWN] * n, np.zeros(n), np.zeros(n, np.int64), [[] for _ in range(n)]
    if not k:
        return langs, score, count, spans
    s = word_scores(words, model)
    path, totals = best_paths(s, words.first, model.params.switch)
    known = model.allowed[words.script].any(axis=1)
    own = np.repeat(np.arange(n), words.first[1:] - words.first[:-1])
    mass = np.bincount(own * k + path, words.chars * known, n * k).reshape(n, k)
    everything = np.bincount(own, words.chars, n)
    change = np.ones(len(path), bool)
    change[1:] = (path[1:] != path[:-1]) | (own[1:] != own[:-1])
    at = np.flatnonzero(change)
    count = np.bincount(own[at], minlength=n)
    stop = np.append(at[1:], len(path))
    for a, b in zip(at.tolist(), stop.tolist()):
        d = own[a]
        spans[d].append((model.langs[path[a]], int(a - words.first[d]), int(b - words.first[d])))
    ascii_letter = _has_ascii_letter(block)
    raw, off = block.data, block.offsets
    for d in range(n):
        if not ascii_letter[d] and not any(c.isalpha() for c in raw[off[d] : off[d + 1]].tobytes().decode("utf-8", "replace")):
            spans[d], count[d] = [], 0
            continue
        if not mass[d].any():
            langs[d] = model.langs[int(model.prior.argmax())]
            continue
        j = int(mass[d].argmax())
        rest = np.delete(totals[d], j)
        margin = totals[d, j] - rest.max() if len(rest) else 50.0
        langs[d], score[d] = model.langs[j], mass[d, j] / everything[d] / (1 + np.exp(-np.clip(margin, -30, 30)))
    return langs, np.clip(score, 0, 1), count, spans


def _has_ascii_letter(block: Block) -> np.ndarray:
    low = FOLD[block.data]
    sums = np.zeros(len(low) + 1, np.int64)
    np.cumsum((low >= 0x61) & (low < 0x7B), out=sums[1:])
    return sums[block.offsets[1:]] > sums[block.offsets[:-1]]


def predict(docs: DataFrame, model: LangModel, with_spans: bool = False) -> DataFrame:
    """doc_id, held_out, lang_pred, score, n_spans (and the spans themselves on request)."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    fields = [("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64()), ("n_spans", pa.int64())]
    if with_spans:
        fields.append(("spans", pa.list_(pa.struct([("lang", pa.string()), ("first", pa.int64()), ("stop", pa.int64())]))))
    schema = pa.schema(fields)

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        cols: dict[str, list] = {"lang_pred": [], "score": [], "n_spans": [], "spans": []}
        for block in text_blocks(batch.column(1)):
            lang, score, count, spans = predict_block(block, sent.value)
            cols["lang_pred"] += lang
            cols["score"] += score.tolist()
            cols["n_spans"] += count.tolist()
            if with_spans:
                cols["spans"] += [[{"lang": a, "first": b, "stop": c} for a, b, c in x] for x in spans]
        return as_batch(cols | {"doc_id": batch.column(0)}, schema)

    ddl = "doc_id long, lang_pred string, score double, n_spans long" + (", spans array<struct<lang:string,first:long,stop:long>>" if with_spans else "")
    out = map_batches(docs.selectExpr("cast(doc_id as bigint) doc_id", "text"), kernel, ddl)
    return out.select("doc_id", held_out(4, 2).alias("held_out"), *[c for c in out.columns if c != "doc_id"])


def languages(docs: DataFrame, params: LangParams = LangParams()) -> DataFrame:
    return predict(docs, train(docs, params))
