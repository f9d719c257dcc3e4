"""Benchmark decontamination by spaced-seed hashing.

A seed is a mask over consecutive words: positions with 1 count, the others are
ignored, so a substituted word spoils only the seeds that look at it.  The
hashes of all seeds of the benchmark items are met by the hashes of every
position of every text; a hit aligns the item with the text, and the alignment
is verified word for word: the best run, in which a mismatch costs more than a
match earns, must hold enough matching words.

Benchmark items enter in blocks of bounded size, each block one pass over the
texts, so nothing that is sent to the tasks grows with either table.

Items of fewer than ``short`` words, which masks may miss, are also seeded by
contiguous pieces: one more piece than the substitutions that verification
accepts in a whole copy, so that one piece is always intact.  Words that repeat
many times in a text and in an item give as many alignments as there are places,
not as pairs of places: a correlation by Fourier transform finds them.

Edge cases: null and empty texts or items match nothing, nor do items under
``min_words`` words; equal items count once, under the smallest id; of a text's
alignments with an item that hold equally many matching words the one that starts
first is reported; repeated rows and ids give repeated rows; no rows on either
side give none; columns other than doc_id and text (item_id and text) are
ignored, whatever their names; long texts are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import Block, Hasher, as_batch, release_memory, spans_of, text_blocks, tidy

#: Masks of weight six and seven for up to every fifth word substituted (fixed values).
MASKS = ("111010111", "11011000111", "1101010011", "111111")


@dataclass(frozen=True)
class SeedParams:
    masks: tuple[str, ...] = MASKS
    min_words: int = 5
    short: int = 20
    enough: int = 10
    share: float = 0.8
    mismatch: float = 1.5
    block_bytes: int = 16 << 20


#: Bytes of text that are read at once: their temporaries take some seventy times as much.
BLOCK = 1 << 18

_HASH = Hasher(seed=43)
_WORD = np.zeros(256, bool)
_WORD[0x30:0x3A] = _WORD[0x41:0x5B] = _WORD[0x61:0x7B] = True
_WORD[0x80:] = True
_FACTORS = np.random.default_rng(97).integers(1, 2**62, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def word_hashes(block: Block) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of a block's words (letters and digits, already lower case) and each text's first word."""
    starts, ends, first = spans_of(block, _WORD[block.data])
    return _HASH.spans(_HASH.prefix(block.data), starts, ends), first


def seed_hashes(w: np.ndarray, mask: str) -> np.ndarray:
    n = len(w) - len(mask) + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = np.full(n, _FACTORS[len(mask)], np.uint64)
    for j, c in enumerate(mask):
        if c == "1":
            h += w[j : j + n] * _FACTORS[j]
    return h * np.uint64(0x9E3779B97F4A7C15)


@dataclass
class SeedIndex:
    """Seeds of a block of items: sorted hashes with (item, position) behind a bitmap."""

    params: SeedParams
    masks: list[str]
    items: list[np.ndarray]
    ids: list[int]
    keys: np.ndarray
    item: np.ndarray
    at: np.ndarray
    bitmap: np.ndarray
    shift: np.uint64

    @classmethod
    def build(cls, rows: list[tuple[int, str]], params: SeedParams) -> SeedIndex:
        seen: dict[bytes, int] = {}
        for i, text in sorted(rows):
            block = next(text_blocks(pa.array([text])), None)
            w = word_hashes(block)[0] if block is not None else np.zeros(0, np.uint64)
            if len(w) >= params.min_words:
                seen.setdefault(w.tobytes(), i)
        items, ids = [np.frombuffer(k, np.uint64) for k in seen], list(seen.values())
        seeds, masks = [(k, m, None) for k in range(len(items)) for m in params.masks], list(params.masks)
        for k, w in enumerate(items):
            if len(w) < params.short:
                pieces = 1 + len(w) - int(np.ceil(params.share * len(w)))
                size = len(w) // pieces
                seeds.append((k, "1" * size, np.arange(pieces) * size))
                masks += ["1" * size] * ("1" * size not in masks)
        keys, item, at = [], [], []
        for k, m, places in sorted(seeds, key=lambda x: x[0]):
            h = seed_hashes(items[k], m)
            places = np.arange(len(h)) if places is None else places
            keys.append(h[places])
            item.append(np.full(len(places), k))
            at.append(places)
        cat = lambda x, t: np.concatenate(x).astype(t) if x else np.zeros(0, t)
        keys, item, at = cat(keys, np.uint64), cat(item, np.int64), cat(at, np.int64)
        order = np.argsort(keys, kind="stable")
        bits = int(np.clip(np.ceil(np.log2(32 * max(len(keys), 1))), 16, 27))
        shift = np.uint64(64 - bits)
        bitmap = np.zeros(1 << bits, bool)
        bitmap[(keys >> shift).astype(np.int64)] = True
        return cls(params, masks, items, ids, keys[order], item[order], at[order], bitmap, shift)

    def overlaps(self, block: Block) -> list[tuple[int, int, int, int, int]]:
        """(text, item id, first word in the text, words, matching words), the best of each text and item."""
        w, first = word_hashes(block)
        parts = [hits for mask in self.masks for hits in self._alignments(w, first, mask)]
        if not parts:
            return []
        text, k, shift = _distinct(*map(np.concatenate, zip(*parts)))
        out = []
        cuts = np.flatnonzero(np.diff(text) | np.diff(k)) + 1
        for run in np.split(np.arange(len(text)), cuts):
            t, i = int(text[run[0]]), int(k[run[0]])
            words, item, best = w[first[t] : first[t + 1]], self.items[i], None
            for s in shift[run].tolist():
                got = self.verify(words, item, s)
                if got and (best is None or (-got[2], got[0]) < (-best[2], best[0])):
                    best = got
                    if got[2] == len(item):
                        break  # shifts rise: no later one starts earlier or matches more
            if best:
                out.append((t, self.ids[i], *best))
        return sorted(out)

    def _alignments(self, w: np.ndarray, first: np.ndarray, mask: str) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Distinct (text, item, shift) that a mask's seeds propose, in parts of bounded size."""
        h = seed_hashes(w, mask)
        where = np.flatnonzero(self.bitmap[(h >> self.shift).astype(np.int64)])
        text = np.searchsorted(first, where, "right") - 1
        inside = where + len(mask) <= first[text + 1]
        where, text = where[inside], text[inside]
        lo, hi = np.searchsorted(self.keys, h[where], "left"), np.searchsorted(self.keys, h[where], "right")
        some = hi > lo
        where, text, lo, n = where[some], text[some], lo[some], (hi - lo)[some]
        if not len(where):
            return
        _, group, size = np.unique(np.stack([text, lo]), axis=1, return_inverse=True, return_counts=True)
        group = group.reshape(-1)
        many = size[group] * n > MANY
        a = np.flatnonzero(~many)
        for part in np.split(a, np.flatnonzero(np.diff(np.cumsum(n[a]) // PART)) + 1):
            m = n[part]
            entry = np.repeat(lo[part], m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
            t = np.repeat(text[part], m)
            yield _distinct(t, self.item[entry], np.repeat(where[part], m) - first[t] - self.at[entry])
        for g in np.unique(group[many]).tolist():
            places = np.flatnonzero(group == g)
            t, entries = int(text[places[0]]), slice(int(lo[places[0]]), int(lo[places[0]] + n[places[0]]))
            here = where[places] - first[t]
            for k in np.unique(self.item[entries]).tolist():
                shift = differences(here, self.at[entries][self.item[entries] == k])
                yield np.full(len(shift), t), np.full(len(shift), k), shift

    def verify(self, words: np.ndarray, item: np.ndarray, shift: int) -> tuple[int, int, int] | None:
        """Best run of the alignment that puts the item's first word at ``shift``."""
        p = self.params
        a, b = max(shift, 0), min(shift + len(item), len(words))
        same = words[a:b] == item[a - shift : b - shift]
        gain = np.concatenate(([0.0], np.cumsum(np.where(same, 1.0, -p.mismatch))))
        low = np.minimum.accumulate(gain)
        end = int((gain - low).argmax())
        start = int(gain[: end + 1].argmin())
        hits = int(same[start:end].sum())
        need = min(p.enough, int(np.ceil(p.share * len(item))))
        return (a + start, end - start, hits) if hits >= need and hits >= p.share * (end - start) else None


#: Pairs of places of one seed that are listed one by one, and pairs listed at a time.
MANY, PART = 1 << 12, 1 << 21


def _distinct(text: np.ndarray, item: np.ndarray, shift: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct triples."""
    order = np.lexsort((shift, item, text))
    text, item, shift = text[order], item[order], shift[order]
    new = np.ones(len(text), bool)
    new[1:] = (np.diff(text) != 0) | (np.diff(item) != 0) | (np.diff(shift) != 0)
    return text[new], item[new], shift[new]


def differences(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distinct values of x - y, by correlation where listing all pairs would take longer."""
    low, width = int(a.min() - b.max()), int(a.max() - a.min() + b.max() - b.min()) + 1
    if len(a) * len(b) <= 16 * width:
        return np.unique(np.subtract.outer(a, b))
    size = 1 << (width - 1).bit_length()
    x, y = np.zeros(size), np.zeros(size)
    x[a - a.min()] = 1
    y[b.max() - b] = 1
    return low + np.flatnonzero(np.fft.irfft(np.fft.rfft(x) * np.fft.rfft(y), size)[:width] > 0.5)


def _indexes(benchmark: DataFrame, params: SeedParams) -> Iterator[Broadcast]:
    """One broadcast index for each block of benchmark items."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.trim(F.regexp_replace(F.lower("text"), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", " ")).alias("text"))
    # Equal items meet before blocks are cut.
    items = items.where("item_id is not null and text <> ''").groupBy("text").agg(F.min("item_id").alias("item_id"))
    size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-size // params.block_bytes))
    for b in range(blocks):
        rows = [(r.item_id, r.text) for r in items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == b).collect()]
        yield benchmark.sparkSession.sparkContext.broadcast(SeedIndex.build(rows, params))


def overlapping_pairs(docs: DataFrame, benchmark: DataFrame, params: SeedParams = SeedParams()) -> DataFrame:
    """(doc_id, item_id, start_word, n_words, n_matching) for every text that holds part of an item."""
    schema = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("start_word", pa.int64()), ("n_words", pa.int64()), ("n_matching", pa.int64())])
    ddl = "doc_id long, item_id long, start_word long, n_words long, n_matching long"
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.lower("text").alias("text"))
    found = None
    for sent in _indexes(benchmark, params):

        def run(batches, sent=sent):
            for batch in batches:
                hits = [(block.first + t, *rest) for block in text_blocks(batch.column(1), BLOCK) for t, *rest in sent.value.overlaps(block)]
                if hits:
                    row, *cols = map(list, zip(*hits))
                    yield as_batch({"doc_id": batch.column(0).take(pa.array(row)), **dict(zip(schema.names[1:], cols))}, schema)

        part = texts.mapInArrow(tidy(run), ddl)
        found = part if found is None else found.unionByName(part)
    return found


def _clean(sent: Broadcast):
    @F.arrow_udf("boolean")
    def clean(parts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in parts:
            out = np.ones(len(texts), bool)
            for block in text_blocks(texts, BLOCK):
                out[[block.first + t for t, *_ in sent.value.overlaps(block)]] = False
            yield pa.array(out)
        release_memory()

    return clean


def clean_documents(docs: DataFrame, benchmark: DataFrame, params: SeedParams = SeedParams()) -> DataFrame:
    """``docs`` without the rows whose text overlaps an item."""
    for sent in _indexes(benchmark, params):
        docs = docs.where(_clean(sent)(F.lower("text")))
    return docs
