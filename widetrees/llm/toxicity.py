"""Toxicity of whole texts: deobfuscate by a noisy channel, then score what was meant.

The channel may have replaced letters by look-alikes (digits and signs, accented,
full-width and styled letters, letters of other scripts), stretched them, or
spread a word over blanks and punctuation.  Each suspicious token becomes a
lattice of readings; Viterbi picks the reading of least channel cost plus
character trigram cost.  Tokens skip the decoder when their lattice has a single
path, or when no reading can meet the lexicon: separators dropped, letters of
other alphabets read as Latin ones and repeated letters written once, they differ
from every entry so written.  Numbers, and words cut by blanks into pieces of more
than three letters, are not decoded; a word is looked for in as many pieces as the
lexicon's longest entry has letters.  Restored and plain words then meet a lexicon
of words and word beginnings with learned log-odds; a small logistic model turns
the strongest hit, the number and the share of hits into a probability.

Lexicon and character model come from all labelled documents but held-out ids.
The logistic model is fitted on evidence that each half of them gets from the
other half's lexicon.  Labelled ids are sent to every task (nine bytes each), so
that texts without a label cross no exchange; the leader holds the words seen in
some documents, and distinct pieces of evidence with their counts.

Edge cases: null and empty texts have no evidence and score low; without usable
labels every score is the prior (0 when there is none); repeated rows and ids give
repeated rows; of readings of equal cost the one found first stays; no rows give
none; columns other than doc_id and text are ignored, whatever their names; tokens
of any length are decoded whole, in time linear in them.
"""

from __future__ import annotations

import functools
import re
import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import FOLD, SPACE, Block, Hasher, as_batch, held_out, labelled, release_memory, sigmoid, spans_of, text_blocks, tidy

#: Letters that a look-alike can stand for (fixed values).
LOOK_ALIKE = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "gb", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "il", "|": "il", "+": "t", "€": "e", "(": "c", "*": "aeiou"}
#: Letters of other scripts, and Latin ones that no decomposition reaches, that look like a Latin letter (fixed values).
OTHER_SCRIPTS = dict(zip("авеікмнорстухјѕԁһԛԝαβεικνορτυχγøłđħŧıɑɡ", "abeikmhopctyxjsdhqwabeiknoptuxyoldhtiag"))


@functools.cache
def latin(c: str) -> str:
    """The ASCII letters that a letter beyond ASCII is read as, a mark as none, else the letter itself."""
    if c in OTHER_SCRIPTS:
        return OTHER_SCRIPTS[c]
    out = "".join(OTHER_SCRIPTS.get(x, x) for x in unicodedata.normalize("NFKD", c).lower() if not unicodedata.combining(x))
    return out if out.isascii() and (out.isalpha() or not out) else c

_LETTER = np.zeros(256, bool)
_LETTER[0x61:0x7B] = _LETTER[0x41:0x5B] = True
_LETTER[0x80:] = True
_LEET = np.zeros(256, bool)
_LEET[[ord(c) for c in LOOK_ALIKE if ord(c) < 128]] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[0x30:0x3A] = True

PREFIXES = (4, 5, 6)


@dataclass(frozen=True)
class ToxParams:
    min_docs: int = 4
    min_odds: float = 2.5
    max_lexicon: int = 30_000
    look_alike: float = 0.7
    drop_look_alike: float = 3.0
    drop_separator: float = 0.2
    bits: int = 22
    tally: int = 100_000


class CharModel:
    """Trigram model of the characters of words, with backing-off by mixture."""

    def __init__(self, words: list[str], weights: list[float]):
        tri: dict[tuple[str, str], dict[str, float]] = {}
        bi: dict[str, dict[str, float]] = {}
        uni: dict[str, float] = {}
        for w, k in zip(words, weights):
            a, b = "^", "^"
            for c in w + "$":
                tri.setdefault((a, b), {})[c] = tri.setdefault((a, b), {}).get(c, 0) + k
                bi.setdefault(b, {})[c] = bi.setdefault(b, {}).get(c, 0) + k
                uni[c] = uni.get(c, 0) + k
                a, b = b, c
        self.tri, self.bi, self.uni = tri, bi, uni
        self.tri_sum = {k: sum(v.values()) for k, v in tri.items()}
        self.bi_sum = {k: sum(v.values()) for k, v in bi.items()}
        self.uni_sum = sum(uni.values()) + 1
        self.memo: dict[tuple[str, str, str], float] = {}

    def cost(self, a: str, b: str, c: str) -> float:
        key = (a, b, c)
        found = self.memo.get(key)
        if found is None:
            p = 0.05 * (self.uni.get(c, 0) + 0.5) / (self.uni_sum + 50)
            if b in self.bi:
                p += 0.25 * self.bi[b].get(c, 0) / self.bi_sum[b]
            if (a, b) in self.tri:
                p += 0.7 * self.tri[a, b].get(c, 0) / self.tri_sum[a, b]
            if len(self.memo) > 200_000:
                self.memo.clear()
            found = self.memo[key] = -float(np.log(p))
        return found


def readings(token: str, p: ToxParams) -> list[list[tuple[str, float]]]:
    """The lattice: for each run of one character, what it may stand for and at what cost."""
    lattice: list[list[tuple[str, float]]] = []
    i = 0
    while i < len(token):
        c, j = token[i], i
        while j < len(token) and token[j] == c:
            j += 1
        n = j - i
        if c in LOOK_ALIKE:
            step = [(x * k, p.look_alike * k + (n - k) * 0.3) for x in LOOK_ALIKE[c] for k in ((1,) if n == 1 else (1, 2))] + [("", p.drop_look_alike * n if n < 3 else p.drop_look_alike)]
        elif not c.isalpha():
            step = [("", p.drop_separator)]
        elif n == 1:
            step = [(c, 0.0)]
        elif n == 2:
            step = [(c + c, 0.0), (c, 3.5)]
        else:
            step = [(c, 0.5), (c + c, 1.0)]
        if not c.isascii() and c.isalpha() and (x := latin(c)) != c:
            step += [(x * (len(out) // len(c)), so_far + p.look_alike) for out, so_far in step]
        lattice.append(step)
        i = j
    return lattice


def restore(token: str, model: CharModel, p: ToxParams) -> str:
    """Cheapest reading of a token."""
    states: dict[tuple[str, str], tuple[float, int]] = {("^", "^"): (0.0, 0)}
    trail: list[tuple[int, str]] = [(-1, "")]
    cost = model.cost
    for step in readings(token, p):
        new: dict[tuple[str, str], tuple[float, int]] = {}
        for (a, b), (so_far, at) in states.items():
            for out, channel in step:
                total, x, y = so_far + channel, a, b
                for c in out:
                    total += cost(x, y, c)
                    x, y = y, c
                old = new.get((x, y))
                if old is None or total < old[0]:
                    trail.append((at, out))
                    new[x, y] = (total, len(trail) - 1)
        states = new
    at = min((so_far + cost(a, b, "$"), at) for (a, b), (so_far, at) in states.items())[1]
    parts = []
    while at > 0:
        at, out = trail[at]
        parts.append(out)
    return "".join(reversed(parts))


@dataclass
class Lexicon:
    """Hashes of words and of beginnings with their log-odds, behind a bitmap."""

    keys: np.ndarray
    odds: np.ndarray
    bitmap: np.ndarray
    shift: np.uint64
    near: Lexicon | None = None  # the entries with repeated letters written once
    longest: int = max(PREFIXES) + 1  # letters of the longest entry; a beginning shows in one letter more

    @classmethod
    def build(cls, keys: np.ndarray, odds: np.ndarray, bits: int) -> Lexicon:
        order = np.argsort(keys)
        shift = np.uint64(64 - bits)
        bitmap = np.zeros(1 << bits, bool)
        bitmap[(keys >> shift).astype(np.int64)] = True
        return cls(keys[order], odds[order].astype(np.float64), bitmap, shift)

    def look_up(self, h: np.ndarray) -> np.ndarray:
        found = np.zeros(len(h))
        if not len(self.keys):
            return found
        maybe = np.flatnonzero(self.bitmap[(h >> self.shift).astype(np.int64)])
        at = np.minimum(np.searchsorted(self.keys, h[maybe]), len(self.keys) - 1)
        same = self.keys[at] == h[maybe]
        found[maybe[same]] = self.odds[at[same]]
        return found


@dataclass
class ToxModel:
    params: ToxParams
    lexicons: list[Lexicon]  # of either half, and of all
    chars: CharModel
    weights: np.ndarray
    learned: tuple[int, int] = (0, 0)  # toxic and all documents it was learned from


_HASH = Hasher(seed=31)
_BEGINS = np.uint64(0x5DEECE66D1234567)  # tells a beginning from a whole word


def _separators(folded: np.ndarray) -> np.ndarray:
    """Bytes of no letter or look-alike: ASCII punctuation, and Unicode punctuation and marks of no width."""
    out = ~(_LETTER[folded] | _LEET[folded])
    if len(folded) and folded.max() >= 0x80:
        after = np.append(folded[1:], np.uint8(0))
        two = folded == 0xC2
        three = ((folded == 0xE2) & ((after == 0x80) | (after == 0x81))) | ((folded == 0xEF) & (after == 0xBB))
        for marks, width in ((two, 2), (three, 3)):
            for k in range(width):
                out[k:] |= marks[: len(marks) - k]
    return out


def _once(folded: np.ndarray, kept: np.ndarray, token: np.ndarray) -> np.ndarray:
    """``kept`` without the characters that repeat the kept one before them in the same token."""
    lead = np.flatnonzero(kept & ((folded & 0xC0) != 0x80))
    if len(lead) < 2:
        return kept
    code = folded[lead].astype(np.int64)
    more = np.zeros((4, len(lead)), bool)
    for k in (1, 2, 3):
        at = np.minimum(lead + k, len(folded) - 1)
        more[k] = (more[k - 1] if k > 1 else True) & (lead + k < len(folded)) & ((folded[at] & 0xC0) == 0x80)
        code |= np.where(more[k], folded[at].astype(np.int64), 0) << (8 * k)
    again = np.flatnonzero((code[1:] == code[:-1]) & (token[lead[1:]] == token[lead[:-1]])) + 1
    out = kept.copy()
    out[lead[again]] = False
    for k in (1, 2, 3):
        out[lead[again][more[k, again]] + k] = False
    return out


def _could_meet(near: Lexicon, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    sums, n = _HASH.prefix(data), ends - starts
    met = near.look_up(_HASH.spans(sums, starts, ends)) > 0
    for k in range(1, max(PREFIXES) + 1):
        some = np.flatnonzero(~met & (n >= k))
        met[some] = near.look_up(_HASH.spans(sums, starts[some], starts[some] + k) ^ _BEGINS) > 0
    return met


#: Letters of a piece between blanks.
SHORT_PIECE = 3


def disguised(block: Block, folded: np.ndarray, lexicon: Lexicon) -> list[tuple[int, str, bool]]:
    """Runs of pieces of a token, and single pieces with repeated letters, that could meet the lexicon."""
    apart = _separators(folded)
    tokens, _, first = spans_of(block, ~SPACE[folded])
    starts, ends, _ = spans_of(block, ~apart)
    if not len(starts) or lexicon.near is None or not len(lexicon.near.keys):
        return []
    owner = np.repeat(np.arange(len(block)), first[1:] - first[:-1])
    of = np.searchsorted(tokens, starts, side="right") - 1
    token = np.zeros(len(folded), np.int64)
    token[tokens] = 1
    token = np.cumsum(token)
    letters = _LETTER[folded] & ~apart
    kept = _once(folded, letters, token)
    at, all_letters, leets = (np.concatenate(([0], np.cumsum(x))) for x in (kept, letters, _LEET[folded]))
    small, raw, found = folded[kept], folded.tobytes(), []
    for more in range(lexicon.longest):
        if len(starts) <= more:
            break
        a, b = starts[: len(starts) - more], ends[more:]
        same = np.flatnonzero(of[: len(of) - more] == of[more:])
        a, b, of_a = a[same], b[same], of[same]
        fit = (leets[b] == leets[a]) & (at[b] > at[a])
        if not more:
            fit &= all_letters[b] - all_letters[a] > at[b] - at[a]
        a, b, of_a = a[fit], b[fit], of_a[fit]
        if not len(same):
            break
        met = np.flatnonzero(_could_meet(lexicon.near, small, at[a], at[b]))
        found += [(int(owner[of_a[i]]), raw[a[i] : b[i]].decode("utf-8", "replace"), False) for i in met.tolist()]
    return found


def over_blanks(block: Block, folded: np.ndarray, lexicon: Lexicon) -> tuple[np.ndarray, np.ndarray]:
    """Text and log-odds of whole words of the lexicon that lie in short pieces between blanks."""
    starts, ends, first = spans_of(block, ~SPACE[folded])
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0)
    owner = np.repeat(np.arange(len(block)), first[1:] - first[:-1])
    lead = np.concatenate(([0], np.cumsum((folded & 0xC0) != 0x80)))
    letters = np.concatenate(([0], np.cumsum(_LETTER[folded])))
    # Punctuation may follow the last piece.
    chars = lead[ends] - lead[starts]
    closed = ends - (~_LETTER[folded[ends - 1]] & (ends - starts > 1))
    short = (letters[closed] - letters[starts] == closed - starts) & (chars - (ends - closed) <= SHORT_PIECE)
    whole = short & (closed == ends)
    kept = ~SPACE[folded]
    at, sums = np.concatenate(([0], np.cumsum(kept))), _HASH.prefix(folded[kept])
    texts, odds = [], []
    begin = np.flatnonzero(whole)
    for more in range(1, lexicon.longest):
        begin = begin[begin + more < len(starts)]
        begin = begin[(owner[begin] == owner[begin + more]) & short[begin + more]]
        if not len(begin):
            break
        a, b = at[starts[begin]], at[closed[begin + more]]
        fit = np.flatnonzero((b - a >= 4) & (b - a <= lexicon.longest))
        got = lexicon.look_up(_HASH.spans(sums, a[fit], b[fit]))
        texts.append(owner[begin[fit[got > 0]]])
        odds.append(got[got > 0])
        begin = begin[whole[begin + more]]
    return (np.concatenate(texts), np.concatenate(odds)) if texts else (np.zeros(0, np.int64), np.zeros(0))


#: How a token's reading meets the lexicon: as a word or its beginning, by all its pieces, as a whole word only.
WORD, PIECES, WHOLE = 0, 1, 2


def in_other_letters(block: Block, folded: np.ndarray, lexicon: Lexicon) -> list[tuple[int, str, int]]:
    """Tokens with letters beyond ASCII that could meet the lexicon once read as Latin letters.

    Accents are also plain spelling in many languages, whose words begin like
    anything, so only whole words count.
    """
    if not len(folded) or folded.max() < 0x80 or lexicon.near is None or not len(lexicon.near.keys):
        return []
    starts, ends, first = spans_of(block, ~SPACE[folded])
    high = np.concatenate(([0], np.cumsum(folded >= 0x80)))
    mine = np.flatnonzero(high[ends] > high[starts])
    _, one, back = np.unique(_HASH.spans(_HASH.prefix(folded), starts[mine], ends[mine]), return_index=True, return_inverse=True)
    raw, tokens, read = folded.tobytes(), [], []
    for i in mine[one].tolist():
        token = raw[starts[i] : ends[i]].decode("utf-8", "replace")
        plain = "".join(latin(c) if not c.isascii() else c for c in token)
        tokens.append(token)
        read.append("".join(c for c in plain if c.isalpha()).lower().encode("utf-8", "replace") if plain != token else b"")
    stop = np.cumsum([len(r) for r in read])
    start, data = stop - [len(r) for r in read], np.frombuffer(b"".join(read), np.uint8)
    token = np.repeat(np.arange(len(read)), stop - start)
    kept = _once(data, np.ones(len(data), bool), token)
    at = np.concatenate(([0], np.cumsum(kept)))
    met = np.zeros(len(read), bool)
    some = np.flatnonzero(at[stop] > at[start])
    met[some] = _could_meet(lexicon.near, data[kept], at[start[some]], at[stop[some]])
    owner = np.repeat(np.arange(len(block)), first[1:] - first[:-1])
    return [(int(owner[i]), tokens[k], WHOLE) for i, k in zip(mine.tolist(), back.tolist()) if met[k]]


def suspicious(block: Block, folded: np.ndarray) -> list[tuple[int, str, bool]]:
    """Tokens with look-alikes, stretched letters or single letters: (text, token, whether spread over separators)."""
    starts, ends, first = spans_of(block, ~SPACE[folded])
    if not len(starts):
        return []
    letter, leet = _LETTER[folded], _LEET[folded]
    lead = letter & ((folded & 0xC0) != 0x80)

    def total(flags):
        out = np.zeros(len(flags) + 1, np.int64)
        np.cumsum(flags, out=out[1:])
        return out

    letters, leets = total(lead), total(leet)
    n_letter = letters[ends] - letters[starts]
    # The core runs from the first letter or look-alike to the last letter or digit.
    opening, closing = np.flatnonzero(letter | leet), np.flatnonzero(letter | _DIGIT[folded])
    if not len(closing):
        return []
    a = np.searchsorted(opening, starts)
    b = np.searchsorted(closing, ends) - 1
    lo = np.where(a < len(opening), opening[np.minimum(a, len(opening) - 1)], ends)
    hi = np.where(b >= 0, closing[np.maximum(b, 0)] + 1, starts)
    ok = (lo < hi) & (lo >= starts) & (hi <= ends)
    lo, hi = np.where(ok, lo, starts), np.where(ok, hi, starts)
    n_leet = leets[hi] - leets[lo]
    triple = np.zeros(len(folded), bool)
    if len(folded) > 2:
        triple[:-2] = (folded[:-2] == folded[1:-1]) & (folded[1:-1] == folded[2:]) & lead[:-2]
    triples = total(triple)
    # A triple belongs to the token that holds all of it.
    has_triple = triples[np.maximum(hi - 2, lo)] > triples[lo]
    n_other = total(~letter & ~leet)
    n_other = n_other[hi] - n_other[lo]
    mixed = (n_leet > 0) & (n_letter >= 1) & (n_leet + n_letter >= 3)
    spread = (n_other >= 2) & (n_letter + n_leet >= 4) & (n_letter + n_leet <= 1.5 * (n_other + 1))
    raw = folded.tobytes()
    owner = np.repeat(np.arange(len(block)), first[1:] - first[:-1])
    found = [(int(owner[i]), raw[lo[i] : hi[i]].decode("utf-8", "replace"), bool(spread[i])) for i in np.flatnonzero(ok & (mixed | has_triple | spread)).tolist()]
    # Runs of three and more one-character tokens, perhaps one word spread over blanks.
    chars = total((folded & 0xC0) != 0x80)
    single = (chars[ends] - chars[starts] == 1) & (letter[starts] | leet[starts])
    edge = np.flatnonzero(np.diff(np.concatenate(([0], single.view(np.int8), [0]))))
    for i, j in zip(edge[::2].tolist(), edge[1::2].tolist()):
        for k0, k1 in _by_owner(owner, i, j):
            if k1 - k0 >= 3 and n_letter[k0:k1].sum() >= 2:
                found.append((int(owner[k0]), raw[starts[k0] : ends[k1 - 1]].decode("utf-8", "replace"), True))
    return found


def _by_owner(owner: np.ndarray, i: int, j: int):
    cuts = (np.flatnonzero(np.diff(owner[i:j])) + 1 + i).tolist()
    return zip([i, *cuts], [*cuts, j])


def hidden(block: Block, folded: np.ndarray, lexicon: Lexicon) -> list[tuple[int, str, int]]:
    """All tokens for the decoder: (text, token, how its reading meets the lexicon)."""
    return suspicious(block, folded) + disguised(block, folded, lexicon) + in_other_letters(block, folded, lexicon)


#: Bytes of text that are read at once: their temporaries take about a hundred times as much.
BLOCK = 1 << 17


class Evidence:
    """Hits of a block's plain and restored words in a lexicon."""

    def __init__(self, model: ToxModel):
        self.model = model
        self.memo: dict[str, str] = {}

    def restored(self, token: str) -> str:
        found = self.memo.get(token)
        if found is None:
            found = restore(token, self.model.chars, self.model.params)
            if len(self.memo) > 100_000:
                self.memo.clear()
            if len(token) <= 64:
                self.memo[token] = found
        return found

    def over(self, texts: pa.Array, lexicon: Lexicon) -> np.ndarray:
        """Of all texts of a column, a block at a time."""
        return np.concatenate([np.zeros((0, 3)), *(self.of(b, lexicon) for b in text_blocks(texts, BLOCK))])

    def of(self, block: Block, lexicon: Lexicon) -> np.ndarray:
        """Per text: strongest log-odds, log count of hits, share of words that hit."""
        folded, n = FOLD[block.data], len(block)
        owner, odds, words = plain_odds(block, folded, lexicon)
        extra_owner, pieces, whole = [], [], []
        for d, token, how in dict.fromkeys(hidden(block, folded, lexicon)):
            word = self.restored(token)
            # No entry is longer than the longest one, and beginnings show in its first letters.
            for i, j in ((i, j) for i in range(len(word)) for j in range(i + 4, min(i + lexicon.longest, len(word)) + 1)) if how == PIECES else ((0, len(word)),):
                extra_owner.append(d)
                pieces.append(word[i:j])
                whole.append(how == WHOLE)
        if pieces:
            raw = [p.encode("utf-8", "replace") for p in pieces]
            small = Block(np.frombuffer(b" ".join(raw), np.uint8), np.zeros(2, np.int64), 0)
            stop = np.cumsum([len(r) + 1 for r in raw]) - 1
            start = np.concatenate(([0], stop[:-1] + 1))
            more = _odds(small.data, start, stop, lexicon, np.array(whole))
            owner, odds = np.concatenate((owner, extra_owner)).astype(np.int64), np.concatenate((odds, more))
        over, more = over_blanks(block, folded, lexicon)
        owner, odds = np.concatenate((owner, over)).astype(np.int64), np.concatenate((odds, more))
        hit = odds >= self.model.params.min_odds
        strongest = np.zeros(n)
        np.maximum.at(strongest, owner[hit], odds[hit])
        count = np.bincount(owner[hit], minlength=n)[:n] if hit.any() else np.zeros(n)
        return np.stack([strongest, np.log1p(count), np.minimum(count / np.maximum(words, 1), 1) * 10], axis=1)


def _odds(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lexicon: Lexicon, whole: np.ndarray | None = None) -> np.ndarray:
    """Log-odds of words, by the word itself or, where not ``whole``, by its beginning."""
    sums = _HASH.prefix(data)
    odds = lexicon.look_up(_HASH.spans(sums, starts, ends))
    for k in PREFIXES:
        long = np.flatnonzero((ends - starts > k) & (True if whole is None else ~whole))
        h = _HASH.spans(sums, starts[long], starts[long] + k) ^ _BEGINS
        odds[long] = np.maximum(odds[long], lexicon.look_up(h))
    return odds


def plain_odds(block: Block, folded: np.ndarray, lexicon: Lexicon):
    starts, ends, first = spans_of(block, _LETTER[folded])
    owner = np.repeat(np.arange(len(block)), first[1:] - first[:-1])
    long = ends - starts >= 3
    return owner[long], _odds(folded, starts[long], ends[long], lexicon), first[1:] - first[:-1]


_WORDS = re.compile(rb"[a-z\x80-\xff]{3,}")


def _lexicon(features: list[bytes], toxic: np.ndarray, clean: np.ndarray, n_toxic: float, n_clean: float, p: ToxParams) -> tuple[Lexicon, np.ndarray]:
    odds = np.log((toxic + 0.5) / (n_toxic + 1)) - np.log((clean + 0.5) / (n_clean + 1))
    keep = np.flatnonzero((toxic >= p.min_docs) & (odds >= p.min_odds))
    keep = keep[np.argsort(-odds[keep], kind="stable")][: p.max_lexicon]
    hashes, near = np.zeros(len(keep), np.uint64), np.zeros(len(keep), np.uint64)
    for i, k in enumerate(keep.tolist()):
        f = features[k]
        begins = f.endswith(b"*")
        f = f.rstrip(b"*")
        data = np.frombuffer(f, np.uint8)
        h = _HASH.spans(_HASH.prefix(data), np.array([0]), np.array([len(f)]))[0]
        hashes[i] = h ^ _BEGINS if begins else h
        once = data[_once(data, np.ones(len(data), bool), np.zeros(len(data), np.int64))]
        h = _HASH.spans(_HASH.prefix(once), np.array([0]), np.array([len(once)]))[0]
        near[i] = h ^ _BEGINS if begins else h
    lexicon = Lexicon.build(hashes, odds[keep], p.bits)
    near = np.unique(near)
    lexicon.near = Lexicon.build(near, np.ones(len(near)), 18)
    lexicon.longest = max([max(PREFIXES) + 1, *(len(features[k]) for k in keep.tolist() if not features[k].endswith(b"*"))])
    return lexicon, keep


def train(docs: DataFrame, labels: DataFrame, params: ToxParams = ToxParams()) -> ToxModel:
    """Fit on labelled rows that are not held out (crc32 of the id modulo 5 is 0)."""
    target = labels.select("doc_id", F.col("toxic").cast("double").alias("y")).where(~held_out(5, 0))
    known = labelled(docs, target).withColumn("half", (F.xxhash64(F.lit("half"), "doc_id") % 2 != 0).cast("int"))
    schema = pa.schema([("feature", pa.binary()), ("t0", pa.int64()), ("c0", pa.int64()), ("t1", pa.int64()), ("c1", pa.int64())])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally: dict[bytes, list[int]] = {}

        def out() -> pa.RecordBatch:
            cols = list(zip(*tally.values())) or [[]] * 4
            return as_batch({"feature": list(tally), **dict(zip(("t0", "c0", "t1", "c1"), map(list, cols)))}, schema)

        for batch in batches:
            for text, y, half in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                words = set(_WORDS.findall((text.as_py() or "").encode().lower()))
                slot = 2 * half + (y < 0.5)
                for w in words | {w[:k] + b"*" for w in words for k in PREFIXES if len(w) > k} | {b""}:
                    tally.setdefault(w, [0, 0, 0, 0])[slot] += 1
                if len(tally) > params.tally:
                    yield out()
                    tally.clear()
        yield out()

    counted = known.select("text", "y", "half").mapInArrow(tidy(count), "feature binary, t0 long, c0 long, t1 long, c1 long")
    summed = counted.groupBy("feature").agg(*[F.sum(c).alias(c) for c in ("t0", "c0", "t1", "c1")])
    # Features seen in few documents carry no weight.
    rows = summed.where(f"t0 + t1 >= {params.min_docs} or feature = X'' or (t0 + t1 + c0 + c1 >= 8 and not endswith(feature, X'2A'))").toArrow()
    features = rows.column("feature").to_pylist()
    t0, c0, t1, c1 = (rows.column(c).to_numpy().astype(np.float64) for c in ("t0", "c0", "t1", "c1"))
    base = features.index(b"") if b"" in features else None
    sums = [float(x[base]) if base is not None else 0.0 for x in (t0, c0, t1, c1)]
    if base is not None:
        for x in (t0, c0, t1, c1):
            x[base] = 0
    halves = [_lexicon(features, t0, c0, sums[0], sums[1], params)[0], _lexicon(features, t1, c1, sums[2], sums[3], params)[0]]
    everything, kept = _lexicon(features, t0 + t1, c0 + c1, sums[0] + sums[2], sums[1] + sums[3], params)
    strong = set(kept.tolist())
    plain = [i for i, f in enumerate(features) if f and not f.endswith(b"*")]
    words = [features[i].decode("utf-8", "replace") for i in plain]
    seen = t0 + t1 + c0 + c1
    chars = CharModel(words, [float(np.log1p(seen[i])) * (20.0 if i in strong else 1.0) for i in plain])
    n_toxic, n_all = sums[0] + sums[2], sum(sums)
    prior = n_toxic / n_all if n_all else 0.0
    model = ToxModel(params, [*halves, everything], chars, np.array([np.log((prior + 1e-6) / (1 - prior + 1e-6)), 0, 0, 0]), (int(n_toxic), int(n_all)))
    if 0 < n_toxic < n_all:
        model.weights = _calibrate(known, model)
    return model


def _calibrate(known: DataFrame, model: ToxModel) -> np.ndarray:
    sent = known.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("y", pa.float64()), *[(f"e{i}", pa.float64()) for i in range(3)]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        evidence = Evidence(sent.value)
        for batch in batches:
            half, y, got = batch.column(2).to_numpy(), [], [np.zeros((0, 3))]
            for k in (0, 1):
                mine = batch.filter(pa.array(half == k))
                if len(mine):
                    got.append(evidence.over(mine.column(0), sent.value.lexicons[1 - k]))
                y.append(mine.column(1))
            e = np.concatenate(got)
            yield as_batch({"y": pa.concat_arrays(y), "e0": e[:, 0], "e1": e[:, 1], "e2": e[:, 2]}, schema)

    found = known.select("text", "y", "half").mapInArrow(tidy(run), "y double, e0 double, e1 double, e2 double")
    # Most documents have no evidence: equal ones are counted where they are, and sums follow one order.
    rows = found.groupBy("y", "e0", "e1", "e2").agg(F.count(F.lit(1)).alias("n")).toArrow().sort_by([(c, "ascending") for c in ("y", "e0", "e1", "e2")])
    n = rows.column("n").to_numpy().astype(float)
    y = (rows.column("y").to_numpy() > 0.5).astype(float)
    x = np.stack([np.ones(len(y)), *[rows.column(f"e{i}").to_numpy() for i in range(3)]], axis=1)
    w, ridge = np.zeros(4), np.diag([1e-3, 0.5, 0.5, 0.5])
    for _ in range(50):
        q = sigmoid(x @ w)
        step = np.linalg.solve(x.T @ (x * (n * (q * (1 - q) + 1e-9))[:, None]) + ridge, x.T @ (n * (y - q)) - ridge @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def score(docs: DataFrame, model: ToxModel, threshold: float = 0.5) -> DataFrame:
    """doc_id, held_out, score and predicted for every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64())])

    def run(batches):
        evidence = Evidence(sent.value)
        for batch in batches:
            e = evidence.over(batch.column(1), sent.value.lexicons[2])
            yield as_batch({"doc_id": batch.column(0), "score": sigmoid(sent.value.weights[0] + e @ sent.value.weights[1:])}, schema)

    scored = docs.selectExpr("cast(doc_id as bigint) doc_id", "text").mapInArrow(tidy(run), "doc_id long, score double")
    return scored.select("doc_id", held_out(5, 0).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def score_column(spark, model: ToxModel):
    """A column function: text to score."""
    sent = spark.sparkContext.broadcast(model)

    @F.arrow_udf("double")
    def scored(parts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        evidence = Evidence(sent.value)
        for texts in parts:
            e = evidence.over(texts, sent.value.lexicons[2])
            yield pa.array(sigmoid(sent.value.weights[0] + e @ sent.value.weights[1:]), pa.float64())
        release_memory()

    return scored


def restored_texts(docs: DataFrame, model: ToxModel) -> DataFrame:
    """doc_id and the text with every suspicious token replaced by its reading."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("restored", pa.string())])

    def run(batches):
        evidence = Evidence(sent.value)
        for batch in batches:
            out = []
            for block in text_blocks(batch.column(1)):
                texts = block.texts()
                folded = FOLD[block.data]
                for d, token, _ in hidden(block, folded, sent.value.lexicons[2]):
                    texts[d] = re.sub(re.escape(token), lambda m, t=token: evidence.restored(t), texts[d], count=1, flags=re.IGNORECASE)
                out += texts
            yield as_batch({"doc_id": batch.column(0), "restored": out}, schema)

    return docs.selectExpr("cast(doc_id as bigint) doc_id", "text").mapInArrow(tidy(run), "doc_id long, restored string")


def toxicity_scores(docs: DataFrame, labels: DataFrame, params: ToxParams = ToxParams()) -> DataFrame:
    return score(docs, train(docs, labels, params))
