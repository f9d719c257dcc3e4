"""Byte-pair encoding by a segment tree over adjacent pair ranks, and its inverse.

A pre-token of n symbols has n-1 adjacent pairs.  Their merge ranks are the
leaves of a minimum segment tree whose keys are ``rank * width + position``, so
the root is always the leftmost pair of lowest rank.  A merge changes at most
three leaves, each repaired in O(log n), so one pre-token costs O(n log n) even
when it is a whole document without a blank.

Results equal those of the tokenizer file's own library with
``add_special_tokens=False``: texts are normalised (NFC, per-character lower
case), split by the file's pattern, mapped to byte symbols, merged.  Strings of
special tokens in a text become their ids.  Decoding joins the tokens' strings
by single blanks, because the file names no decoder.

Edge cases: a null text counts as empty; an empty text has no ids, the digest of
no bytes and an empty decoded text; repeated rows and ids give repeated rows; no
rows give none; columns other than doc_id and text are ignored, whatever their
names; equal ranks go to the leftmost pair; a pre-token of any length is encoded
whole.  Letters, numbers, case and composition are those of the Unicode versions
that the library was built with, code point by code point.
"""

from __future__ import annotations

import hashlib
import json
import re
import struct
import unicodedata

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from widetrees.llm.common import as_batch, kept, map_batches

SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
_ARROW = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

#: Words of one generation of the memo in a Python worker.  When a generation is
#: full it becomes the old one, and words met again move to the new one.
MEMO_WORDS = 150_000

#: Unicode White_Space inside a character class (fixed by the standard).
_BLANK = r"\t-\r \x85\xa0  -     　"
#: Latin letters U+00C0..U+024F without the two arithmetic signs.
_LATIN = "À-ÖØ-öø-ɏ"
_PLAIN = re.compile(f"[\\x00-\\x7f{_LATIN}]*")

# The library's three Unicode versions, as ranges of code points in hexadecimal (fixed values).
#: Letters and numbers that its pattern knows and Unicode 15.1 does not (added by 16.0).
NEW_LETTERS = "1c89-1c8a a7cb-a7cd a7da-a7dc 105c0-105f3 10d4a-10d65 10d6f-10d85 10ec2-10ec4 11380-11389 1138b 1138e 11390-113b5 113b7 113d1 113d3 11bc0-11be0 13460-143fa 16100-1611d 16d40-16d6c 18cff 1e5d0-1e5ed 1e5f0"
NEW_NUMBERS = "10d40-10d49 116d0-116e3 11bf0-11bf9 16130-16139 16d70-16d79 1ccf0-1ccf9 1e5f1-1e5fa"
#: Marks younger than its composition tables (9.0): it neither reorders nor composes over them.
YOUNG_MARKS = "7fd 898-89f 8ca-8d3 9fe c3c d3b-d3c eba 1715 1abf-1ace 1df6-1dfa a82c 10d24-10d27 10eab-10eac 10efd-10eff 10f46-10f50 10f82-10f85 11070 1133b 1145e 11839-1183a 11930 11938 1193d-1193e 11943 119e0 11a34 11a47 11a99 11d42 11d44-11d45 11d97 11f41-11f42 16ff0-16ff1 1e08f 1e130-1e136 1e2ae 1e2ec-1e2ef 1e4ec-1e4ef"
#: Capitals whose lower case came with 16.0 and 17.0: stretches moved by a distance, and single pairs.
NEW_CASES = ((0x10D50, 0x10D65, 0x20), (0x16EA0, 0x16EB8, 0x1B), (0x1C89, 0x1C89, 1), (0xA7CC, 0xA7CC, 1), (0xA7CE, 0xA7CE, 1), (0xA7D2, 0xA7D2, 1), (0xA7D4, 0xA7D4, 1), (0xA7DA, 0xA7DA, 1))
NEW_CASE_PAIRS = {0xA7CB: 0x264, 0xA7DC: 0x19B}


def _points(ranges: str) -> set[int]:
    edge = [[int(x, 16) for x in r.split("-")] for r in ranges.split()]
    return {c for e in edge for c in range(e[0], e[-1] + 1)}


def _char_class(points: set[int]) -> str:
    """The inside of a character class that holds exactly these code points."""
    found: list[list[int]] = []
    for c in sorted(points):
        if found and found[-1][1] == c - 1:
            found[-1][1] = c
        else:
            found.append([c, c])
    return "".join(re.escape(chr(a)) + (f"-{re.escape(chr(b))}" if b > a else "") for a, b in found)


def _category(first: str, added: str) -> set[int]:
    """Code points of a general category in the library's version."""
    if unicodedata.unidata_version != "15.1.0":
        raise RuntimeError(f"the ranges above were compared with Unicode 15.1, not with Python's {unicodedata.unidata_version}")
    return {c for c in range(0x110000) if unicodedata.category(chr(c))[0] == first} | _points(added)


_YOUNG = re.compile(f"([{_char_class(_points(YOUNG_MARKS))}])")
_CASES = {c: c + d for a, b, d in NEW_CASES for c in range(a, b + 1)} | NEW_CASE_PAIRS | {ord("Σ"): ord("σ")}
_CASED = re.compile(f"[{_char_class(set(_CASES))}]")


def composed(text: str) -> str:
    """NFC with the composition tables of the library's version."""
    if text.isascii() or unicodedata.is_normalized("NFC", text):
        return text
    if _YOUNG.search(text):
        return "".join(unicodedata.normalize("NFC", part) for part in _YOUNG.split(text))
    return unicodedata.normalize("NFC", text)


class MinTree:
    """Minimum segment tree with point update over a fixed number of leaves."""

    __slots__ = ("size", "node")

    def __init__(self, keys: list[int], none: int):
        size = 1
        while size < len(keys):
            size *= 2
        node = [none] * size + keys + [none] * (size - len(keys))
        for i in range(size - 1, 0, -1):
            a, b = node[2 * i], node[2 * i + 1]
            node[i] = a if a < b else b
        self.size, self.node = size, node

    def least(self) -> int:
        return self.node[1]

    def put(self, leaf: int, key: int) -> None:
        node, i = self.node, leaf + self.size
        node[i] = key
        while i > 1:
            other = node[i ^ 1]
            low = key if key < other else other
            i >>= 1
            if node[i] == low:
                return
            node[i] = key = low


class WordBPE:
    """Encoder and decoder of one tokenizer file of the word-end kind."""

    NONE = 1 << 62

    def __init__(self, spec: dict, memo_words: int = MEMO_WORDS):
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.piece = {i: s for s, i in self.vocab.items()} | {i: s for s, i in self.special.items()}
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, pair in enumerate(model["merges"]):
            left, right = pair if isinstance(pair, list) else pair.split(" ")
            joined = self.vocab.get(left + right)
            if left in self.vocab and right in self.vocab and joined is not None:
                self.merge.setdefault((self.vocab[left], self.vocab[right]), (rank, joined))
        pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        letters, numbers = _char_class(_category("L", NEW_LETTERS)), _char_class(_category("N", NEW_NUMBERS))
        self._any = re.compile(pattern.replace(r"[\p{L}]", f"[{letters}]").replace(r"[\p{N}]", f"[{numbers}]").replace(r"\s\p{L}\p{N}", _BLANK + letters + numbers))
        plain = pattern.replace(r"[\p{L}]", f"[a-zA-Z{_LATIN}]").replace(r"[\p{N}]", "[0-9]").replace(r"\s\p{L}\p{N}", f"{_BLANK}a-zA-Z0-9{_LATIN}")
        self._plain = re.compile(plain)
        self._cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self._symbol = byte_symbols()
        self._memo: dict[str, tuple[bytes, str]] = {}
        self._old: dict[str, tuple[bytes, str]] = {}
        self._memo_words = memo_words

    @classmethod
    def from_file(cls, path: str) -> WordBPE:
        with open(path, encoding="utf-8") as f:
            return cls(json.load(f))

    def merge_word(self, word: str) -> list[int]:
        """Ids of one pre-token."""
        raw = [self._symbol[b] for b in word.encode("utf-8")]
        if self.suffix and raw:
            raw[-1] += self.suffix
        ids = [self.vocab[s] for s in raw if s in self.vocab]
        n = len(ids)
        if n < 2:
            return ids
        none, merge, get = self.NONE, self.merge, self.merge.get
        keys = [none] * (n - 1)
        for i in range(n - 1):
            hit = get((ids[i], ids[i + 1]))
            if hit:
                keys[i] = hit[0] * n + i
        tree = MinTree(keys, none)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        while (key := tree.least()) < none:
            i = key % n
            j = after[i]
            ids[i] = merge[ids[i], ids[j]][1]
            ids[j] = -1
            k = after[i] = after[j]
            if j < n - 1:
                tree.put(j, none)
            if k < n:
                before[k] = i
                hit = get((ids[i], ids[k]))
                tree.put(i, hit[0] * n + i if hit else none)
            else:
                tree.put(i, none)
            h = before[i]
            if h >= 0:
                hit = get((ids[h], ids[i]))
                tree.put(h, hit[0] * n + h if hit else none)
        return [x for x in ids if x >= 0]

    def _word(self, word: str) -> tuple[bytes, str]:
        found = self._old.get(word)
        if found is None:
            ids = self.merge_word(word)
            found = struct.pack(f"<{len(ids)}I", *ids), " ".join([self.piece[i] for i in ids])
        if len(word) <= 64:
            if len(self._memo) >= self._memo_words:
                # Both dictionaries keep their identity: encoders hold on to their methods.
                self._old.clear()
                self._old.update(self._memo)
                self._memo.clear()
            self._memo[word] = found
        return found

    def split(self, text: str) -> list[str]:
        """Pre-tokens of a text without special strings."""
        text = composed(text)
        # Case goes by character: no form depends on what follows.
        text = (text.translate(_CASES) if not text.isascii() and _CASED.search(text) else text).lower()
        return (self._plain if text.isascii() or _PLAIN.fullmatch(text) else self._any).findall(text)

    def encode_packed(self, text: str) -> tuple[bytes, str]:
        """Ids as little-endian 32-bit integers, and the decoded text."""
        get, new = self._memo.get, self._word
        if self._cut and "<" in text and self._cut.search(text):
            packed, shown = [], []
            for k, part in enumerate(self._cut.split(text)):
                if k % 2:
                    packed.append(struct.pack("<I", self.special[part]))
                    shown.append(part)
                    continue
                for w in self.split(part):
                    p, s = get(w) or new(w)
                    packed.append(p)
                    if s:
                        shown.append(s)
            return b"".join(packed), " ".join(shown)
        found = [get(w) or new(w) for w in self.split(text)]
        return b"".join([p for p, _ in found]), " ".join([s for _, s in found if s])

    def encode(self, text: str) -> np.ndarray:
        return np.frombuffer(self.encode_packed(text)[0], dtype="<u4")

    def decode(self, ids) -> str:
        return " ".join(self.piece[int(i)] for i in ids if int(i) in self.piece)


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies.

    Printable Latin-1 bytes stand for themselves; the rest take, in order, the
    code points from 256 on.
    """
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return [chr(b) if b in set(shown) else chr(256 + hidden.index(b)) for b in range(256)]


def loaded(path: str) -> WordBPE:
    """The tokenizer of a file, built once in each Python worker and kept with its words while tasks need it."""
    return kept(path, lambda: WordBPE.from_file(path))


def token_digests(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id, n_tokens, and SHA-256 of the packed ids and of the decoded text."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        coder = loaded(tokenizer_path)
        n, ids, back = [], [], []
        for text in batch.column(1):
            packed, shown = coder.encode_packed(text.as_py() or "")
            n.append(len(packed) // 4)
            ids.append(hashlib.sha256(packed).hexdigest())
            back.append(hashlib.sha256(shown.encode("utf-8")).hexdigest())
        return as_batch({"doc_id": batch.column(0), "n_tokens": n, "ids_sha256": ids, "decoded_sha256": back}, _ARROW)

    return map_batches(docs.selectExpr("cast(doc_id as bigint) doc_id", "text"), kernel, SCHEMA, tokenizer_path)


def encode_documents(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id with the token ids themselves and the decoded text."""
    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int64())), ("decoded", pa.string())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        coder = loaded(tokenizer_path)
        done = [coder.encode_packed(t.as_py() or "") for t in batch.column(1)]
        return as_batch({"doc_id": batch.column(0), "ids": [np.frombuffer(p, "<u4").astype(np.int64) for p, _ in done], "decoded": [s for _, s in done]}, schema)

    return map_batches(docs.selectExpr("cast(doc_id as bigint) doc_id", "text"), kernel, "doc_id long, ids array<long>, decoded string", tokenizer_path)


def decode_ids(encoded: DataFrame, tokenizer_path: str) -> DataFrame:
    """doc_id and the text that an ``ids`` column stands for."""
    schema = pa.schema([("doc_id", pa.int64()), ("decoded", pa.string())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        coder = loaded(tokenizer_path)
        return as_batch({"doc_id": batch.column(0), "decoded": [coder.decode(x.as_py() or []) for x in batch.column(1)]}, schema)

    return map_batches(encoded.select("doc_id", "ids"), kernel, "doc_id long, decoded string", tokenizer_path)
