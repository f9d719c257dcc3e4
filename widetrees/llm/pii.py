"""Personal data: generators propose spans, boosted trees judge them, thresholds select.

Base spans follow fixed patterns (email, ip, card, phone) and always stay.
High-recall generators add candidates that may overlap: other spellings of the
same kinds, secrets after a keyword, access keys, national ids and account
numbers.  A candidate's format and context give numeric features; gradient
boosted trees (logistic loss, depth-wise, histogram splits) score it; the score
is calibrated on folds the trees did not see, and each kind's threshold is the
smallest calibrated score that keeps the wanted precision there.  Of
overlapping selected candidates the best scored stays.

The trees are fitted on candidates of at most ``max_documents`` documents, whose
weak labels say whether the fixed patterns accept the same span, together with
generated examples of every kind and of common look-alikes (dates, versions,
prices, hashes).  Everything else sees every whole text.

Matching works on UTF-8 bytes in time linear in the text and, for overlaps,
logarithmic in its spans; offsets are reported in code points, end exclusive.
Edge cases: a null text counts as empty; no spans give the digest of an empty
string and an empty list; spans that start together are listed by kind; equal
scores go to the earlier, then the longer candidate; repeated rows and ids give
repeated rows; no rows give none; columns other than doc_id and text are ignored
(and kept by the redaction), whatever their names; texts of any length are
searched whole, and values of any length are proposed whole.
"""

from __future__ import annotations

import bisect
import hashlib
import itertools
import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import as_batch, bounded_ids, map_batches, release_memory, sigmoid

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "secret", "id")

_LOCAL = re.compile(rb"[A-Za-z0-9._%+-]+\Z")
_DOMAIN = re.compile(rb"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(rb"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(rb"[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(rb"\+[0-9][ ().0-9-]+[0-9]")
_LOCAL_BYTES = frozenset(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def luhn(digits: bytes) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        d -= 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def _digits(raw: bytes) -> bytes:
    return bytes(c for c in raw if 48 <= c < 58)


def base_spans(raw: bytes) -> list[tuple[int, int, str]]:
    """(start, end, kind) in bytes, by start and then kind in the order of BASE_KINDS."""
    out = []
    done, at = 0, raw.find(b"@")
    while at >= 0:
        a = at
        while a > done and raw[a - 1] in _LOCAL_BYTES:
            a -= 1
        m = _DOMAIN.match(raw, at + 1) if a < at else None
        if m:
            out.append((a, m.end(), "email"))
            done = m.end()
        at = raw.find(b"@", max(at + 1, done))
    if re.search(rb"[0-9]", raw):
        for m in _IP.finditer(raw):
            if all(len(p.lstrip(b"0")) <= 3 and int(p.lstrip(b"0") or b"0") <= 255 for p in m[0].split(b".")):
                out.append((*m.span(), "ip"))
        for m in _CARD.finditer(raw):
            if m.end() - m.start() >= 12:
                d = _digits(m[0])
                if 12 <= len(d) <= 19 and luhn(d):
                    out.append((*m.span(), "card"))
        for m in _PHONE.finditer(raw):
            if 9 <= len(_digits(m[0])) <= 15:
                out.append((*m.span(), "phone"))
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


#: High-recall patterns by kind; group 1, where there is one, is the span itself.
GENERATORS = (
    ("email", re.compile(rb"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{2,}+(?: ?[\[(]at[\])] ?| at )[A-Za-z0-9-]{2,}+(?:(?: ?[\[(]dot[\])] ?| dot |\.)[A-Za-z0-9-]{2,}+)+", re.I)),
    ("email", re.compile(rb"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")),
    ("phone", re.compile(rb"(?<![0-9.])(?:\+|00|\()?[0-9]{2,4}\)?(?:[ ./-][0-9]{2,4}){1,4}(?![0-9])")),
    ("card", re.compile(rb"(?<![0-9])[0-9]{4}(?:[ -]?[0-9]{4}){2,3}[0-9]{0,3}(?![0-9])")),
    ("ip", re.compile(rb"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9])")),
    ("ip", re.compile(rb"(?<![0-9A-Fa-f:])[0-9A-Fa-f]{1,4}(?::[0-9A-Fa-f]{1,4}){7}(?![0-9A-Fa-f:])")),
    ("id", re.compile(rb"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])")),
    ("id", re.compile(rb"\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b")),
    ("secret", re.compile(rb"\b(?:pass(?:word|wd)?|pwd|token|secret|api[_ -]?key|key)\b\s{0,3}[=:]\s{0,3}[\"']?([^\s\"']{6,}+)", re.I)),
    ("secret", re.compile(rb"(?<![A-Za-z0-9])[A-Z0-9]{16,}+(?![A-Za-z0-9])")),
    ("secret", re.compile(rb"(?<![A-Za-z0-9_/+-])[A-Za-z0-9_/+-]{20,}+(?![A-Za-z0-9_/+-])")),
)

#: What every proposal holds: a digit, an at sign in some spelling, a keyword with its mark, or eight groups of an address.
_ANY = re.compile(rb"[0-9@]|[ \[(]at[\]) ]|(?:pass(?:word|wd)?|pwd|token|secret|key)\s{0,3}[=:]|(?::[0-9A-F]{1,4}){7}", re.I)

_CUES = (
    re.compile(rb"tel|phone|call|mobile|fax|whatsapp|text me", re.I),
    re.compile(rb"mail|contact|write to|reach", re.I),
    re.compile(rb"card|visa|master|amex|credit|payment", re.I),
    re.compile(rb"\bip\b|host|server|address|login from", re.I),
    re.compile(rb"pass|pwd|token|secret|key|credential", re.I),
    re.compile(rb"ssn|social|iban|account|passport|tax", re.I),
    re.compile(rb"isbn|version|order|invoice|page|section|date|since|until|commit|sha|uuid|price|total", re.I),
)
FEATURES = ("kind", "length", "digits", "letters", "upper", "separators", "groups", "longest_group", "shortest_group", "luhn", "parts_ok", "entropy", "at", "dots", "plus", "paren", "before", "after", "mod97", "hex", *[f"cue{i}" for i in range(len(_CUES))])


def _mod97(raw: bytes) -> bool:
    s = raw.replace(b" ", b"")
    if not 15 <= len(s) <= 34 or not s[:2].isalpha():
        return False
    s = s[4:] + s[:4]
    try:
        return int("".join(str(int(chr(c), 36)) for c in s)) % 97 == 1
    except ValueError:
        return False


def features(raw: bytes, a: int, b: int, kind: str) -> list[float]:
    span = raw[a:b]
    d = _digits(span)
    groups = [len(g) for g in re.findall(rb"[0-9]+", span)] or [0]
    n = len(span)
    entropy = -sum(c / n * math.log2(c / n) for c in Counter(span).values()) if n else 0.0
    parts = span.split(b".")
    before, after = raw[a - 1 : a], raw[b : b + 1]
    cls = lambda c: 0 if not c else 1 if c.isspace() else 2 if c.isalnum() else 3 if c in b".,;:!?)" else 4
    context = raw[max(0, a - 24) : a]
    return [
        KINDS.index(kind), n, len(d), sum(65 <= c < 91 or 97 <= c < 123 for c in span), sum(65 <= c < 91 for c in span),
        sum(c in b" -./()" for c in span), len(groups), max(groups), min(groups), len(d) >= 12 and luhn(d),
        len(parts) == 4 and all(p.isdigit() and int(p[:9]) < 256 for p in parts), entropy, b"@" in span, span.count(b"."), span[:1] == b"+", b"(" in span,
        cls(before), cls(after), _mod97(span), all(c in b"0123456789abcdefABCDEF" for c in span), *[bool(c.search(context)) for c in _CUES],
    ]


class Cover:
    """Sorted spans, asked in logarithmic time."""

    def __init__(self, spans: list[tuple[int, int, str]]):
        self.starts = [s[0] for s in spans]
        self.reach = list(itertools.accumulate((s[1] for s in spans), max))

    def meets(self, a: int, b: int) -> bool:
        """Does some span overlap [a, b)?"""
        i = bisect.bisect_left(self.starts, b)
        return i > 0 and self.reach[i - 1] > a

    def holds(self, a: int, b: int) -> bool:
        """Does some span hold all of [a, b)?"""
        i = bisect.bisect_right(self.starts, a)
        return i > 0 and self.reach[i - 1] >= b


def candidates(raw: bytes) -> list[tuple[int, int, str]]:
    """Overlapping proposals of every generator, without repeats."""
    if not _ANY.search(raw):
        return []
    found = {}
    for kind, pattern in GENERATORS:
        g = 1 if pattern.groups else 0
        for m in pattern.finditer(raw):
            a, b = m.span(g)
            if kind != "secret" or g or any(48 <= c < 58 for c in m[0]):
                found[a, b, kind] = None
    return list(found)


@dataclass
class BoostedTrees:
    """Depth-wise boosted trees over quantile bins, logistic loss, second order."""

    cuts: list[np.ndarray]
    bias: float
    trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]]  # feature, bin, value by heap position
    depth: int
    rate: float

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 4, rate: float = 0.2, lam: float = 1.0, bins: int = 32) -> BoostedTrees:
        cuts = [np.unique(np.quantile(x[:, j], np.arange(1, bins) / bins)) if len(x) else np.zeros(0) for j in range(x.shape[1])]
        prior = float(np.clip(y.mean() if len(y) else 0.0, 1e-3, 1 - 1e-3))
        model = cls(cuts, float(np.log(prior / (1 - prior))), [], depth, rate)
        if not len(y) or y.min() == y.max():
            return model
        b = model._bin(x)
        f = np.full(len(y), model.bias)
        for _ in range(trees):
            p = sigmoid(f)
            tree = model._grow(b, p - y, p * (1 - p), lam, bins + 1)
            model.trees.append(tree)
            f += rate * model._leaf(b, tree)
        return model

    def _bin(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, x[:, j], side="right") for j, c in enumerate(self.cuts)], axis=1) if len(x) else np.zeros((0, len(self.cuts)), np.int64)

    def _grow(self, b, g, h, lam, bins):
        size = 2 ** (self.depth + 1) - 1
        feature, cut, value = np.full(size, -1), np.zeros(size, np.int64), np.zeros(size)
        node, m = np.zeros(len(g), np.int64), b.shape[1]
        for level in range(self.depth + 1):
            lo, n = 2**level - 1, 2**level
            live = node >= lo
            local = node[live] - lo
            gs, hs = np.bincount(local, g[live], n), np.bincount(local, h[live], n)
            value[lo : lo + n] = -gs / (hs + lam)
            if level == self.depth:
                break
            best = np.full(n, 1e-6)
            for j in range(m):
                key = local * bins + b[live, j]
                gl = np.bincount(key, g[live], n * bins).reshape(n, bins).cumsum(axis=1)[:, :-1]
                hl = np.bincount(key, h[live], n * bins).reshape(n, bins).cumsum(axis=1)[:, :-1]
                gain = gl**2 / (hl + lam) + (gs[:, None] - gl) ** 2 / (hs[:, None] - hl + lam) - (gs**2 / (hs + lam))[:, None]
                gain[(hl < 0.5) | (hs[:, None] - hl < 0.5)] = 0
                at = gain.argmax(axis=1)
                top = gain[np.arange(n), at]
                won = top > best
                best[won], feature[lo : lo + n][won], cut[lo : lo + n][won] = top[won], j, at[won]
            split = live & (feature[node] >= 0)
            rows = np.flatnonzero(split)
            node[rows] = 2 * node[rows] + 1 + (b[rows, feature[node[rows]]] > cut[node[rows]])
        return feature, cut, value

    def _leaf(self, b, tree):
        feature, cut, value = tree
        node = np.zeros(len(b), np.int64)
        for _ in range(self.depth):
            rows = np.flatnonzero(feature[node] >= 0)
            node[rows] = 2 * node[rows] + 1 + (b[rows, feature[node[rows]]] > cut[node[rows]])
        return value[node]

    def logits(self, x: np.ndarray) -> np.ndarray:
        b, f = self._bin(x), np.full(len(x), self.bias)
        for tree in self.trees:
            f += self.rate * self._leaf(b, tree)
        return f


@dataclass(frozen=True)
class PIIParams:
    max_documents: int = 4000
    max_candidates: int = 40_000
    generated: int = 4000
    precision: float = 0.97
    folds: int = 3
    seed: int = 5


@dataclass
class PIIModel:
    trees: BoostedTrees
    scale: tuple[float, float]
    threshold: dict[str, float]

    def score(self, x: np.ndarray) -> np.ndarray:
        return sigmoid(self.scale[0] + self.scale[1] * self.trees.logits(x))


def generated_examples(n: int, seed: int) -> list[tuple[bytes, int]]:
    """Snippets with one marked value each: (text with \\x01value\\x01 marks, 1 if personal)."""
    rng = np.random.default_rng(seed)
    r = lambda k: "".join(map(str, rng.integers(0, 10, k)))
    pick = lambda *x: x[int(rng.integers(len(x)))]
    word = lambda k: "".join(chr(97 + int(c)) for c in rng.integers(0, 26, k))
    token = lambda k, pool: "".join(pool[int(i)] for i in rng.integers(0, len(pool), k))
    hexes, mixed, big = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

    def card(good: bool) -> str:
        head = pick("4", "5", "3") + r(14)
        for c in "0123456789":
            if luhn((head + c).encode()) == good:
                return head + c
        return head + "0"

    def iban() -> str:
        body, country = r(18), pick("DE", "FR", "ES", "NL")
        rest = int("".join(str(int(c, 36)) for c in body + country + "00")) % 97
        return f"{country}{98 - rest:02d}{body}"

    good = (
        lambda: (pick("call ", "tel ", "phone: ", "", "mobile "), pick(f"({r(3)}) 555-{r(4)}", f"{r(3)}-555-{r(4)}", f"{r(3)}.555.{r(4)}", f"0{r(3)} {r(3)} {r(4)}", f"00{r(2)} {r(3)} {r(3)} {r(4)}")),
        lambda: (pick("mail ", "write to ", "contact ", ""), pick(f"{word(5)}.{word(4)} at {word(6)} dot com", f"{word(6)} [at] {word(5)}.org", f"{word(4)}(at){word(6)}(dot)net", f"{word(5)}{r(2)}@{word(5)}.com")),
        lambda: (pick("ssn ", "social ", "tax id "), f"{r(3)}-{r(2)}-{r(4)}"),
        lambda: (pick("iban ", "account ", ""), iban()),
        lambda: (pick("password=", "password: ", "pwd=", "token = ", "secret: ", "api_key="), pick(token(18, hexes), token(40, hexes), token(24, mixed), token(12, mixed) + r(2))),
        lambda: (pick("key ", "", "and "), "AKIA" + token(16, big)),
        lambda: (pick("card ", "visa ", "", "pay with "), card(True)),
        lambda: (pick("ip ", "host ", "server ", "", "from "), ".".join(str(int(rng.integers(1, 256))) for _ in range(4))),
        lambda: (pick("ip ", "host "), ":".join(token(4, hexes) for _ in range(8))),
    )
    bad = (
        lambda: (pick("on ", "since ", "date ", ""), pick(f"20{r(2)}-0{r(1)}-1{r(1)}", f"1{r(1)}/0{r(1)}/20{r(2)}", f"1{r(1)}.0{r(1)}.20{r(2)}", f"19{r(2)}-20{r(2)}")),
        lambda: (pick("pages ", "page ", "section ", "about "), pick(f"{r(3)}-{r(3)}", f"{r(2)}.{r(2)}", f"{r(3)} {r(3)}")),
        lambda: (pick("isbn ", "ISBN "), f"978-3-16-{r(6)}-{r(1)}"),
        lambda: (pick("total ", "price ", ""), f"{r(3)} {r(3)} {r(3)}"),
        lambda: (pick("order ", "invoice ", "", "no "), card(False)),
        lambda: (pick("version ", "release "), f"{r(1)}.{r(2)}.{r(3)}.9{r(2)}"),
        lambda: (pick("", "see "), f"{word(4)} at {word(5)}.{word(6)} {word(3)}"),
        lambda: (pick("commit ", "sha ", "uuid "), pick(token(40, hexes), f"{token(8, hexes)}-{token(4, hexes)}-4{token(3, hexes)}-{token(12, hexes)}")),
        lambda: (pick("the ", "a "), f"{word(9)}-{word(6)}-{word(7)}{r(1)}"),
        lambda: (pick("the ", "CHAPTER "), "".join(word(1).upper() for _ in range(17)) + r(1)),
        lambda: (pick("the key: ", "token: "), word(int(rng.integers(6, 12)))),
    )
    out = []
    for i in range(n):
        lead, value = pick(*(good if i % 2 else bad))()
        out.append((f"{word(5)} {word(3)} {lead}\x01{value}\x01{pick(' ', '. ', ', ')}{word(4)} {word(6)}".encode(), i % 2))
    return out


def _generated_rows(params: PIIParams) -> tuple[list[list[float]], list[int]]:
    xs, ys = [], []
    for text, y in generated_examples(params.generated, params.seed):
        lead, value, rest = text.split(b"\x01")
        raw, a, b = lead + value + rest, len(lead), len(lead) + len(value)
        for s, e, kind in candidates(raw):
            if s < b and a < e:
                # A positive's candidate counts where it covers most of the marked value.
                xs.append(features(raw, s, e, kind))
                ys.append(int(y and min(e, b) - max(s, a) >= 0.8 * (b - a)))
    return xs, ys


def train(docs: DataFrame, params: PIIParams = PIIParams()) -> PIIModel:
    ids = bounded_ids(docs.where(F.col("text").rlike("[0-9@]")), params.max_documents)
    sample = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id", "left_semi")
    schema = pa.schema([("x", pa.list_(pa.float64())), ("y", pa.int64()), ("h", pa.int64())])

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        xs, ys, hs = [], [], []
        for text in batch.column(0):
            raw = (text.as_py() or "").encode()
            base = base_spans(raw)
            cover = {kind: Cover([s for s in base if s[2] == kind]) for kind in BASE_KINDS}
            for a, b, kind in candidates(raw):
                if kind in BASE_KINDS:
                    xs.append([float(v) for v in features(raw, a, b, kind)])
                    ys.append(int(cover[kind].meets(a, b)))
                    hs.append(int.from_bytes(hashlib.sha256(raw[max(0, a - 8) : b]).digest()[:7], "little"))
        return as_batch({"x": xs, "y": ys, "h": hs}, schema)

    rows = map_batches(sample.select("text"), kernel, "x array<double>, y long, h long").orderBy("h", "y").limit(params.max_candidates).toArrow()
    weak = np.array(rows.column("x").to_pylist(), float).reshape(rows.num_rows, len(FEATURES))
    xs, ys = _generated_rows(params)
    x = np.concatenate([np.array(xs, float).reshape(len(xs), len(FEATURES)), weak])
    y = np.concatenate([np.array(ys, float), rows.column("y").to_numpy().astype(float)])
    return fit(x, y, params)


def fit(x: np.ndarray, y: np.ndarray, params: PIIParams = PIIParams()) -> PIIModel:
    """Trees on all rows; scale and thresholds on scores from trees that did not see the row."""
    fold = np.random.default_rng(params.seed).integers(0, params.folds, len(y))
    z = np.zeros(len(y))
    for k in range(params.folds):
        z[fold == k] = BoostedTrees.fit(x[fold != k], y[fold != k]).logits(x[fold == k])
    a, b = 0.0, 1.0
    for _ in range(30):
        p = sigmoid(a + b * z)
        g = np.array([(p - y).sum(), ((p - y) * z).sum() + 1e-3 * (b - 1)])
        w = p * (1 - p) + 1e-9
        hess = np.array([[w.sum(), (w * z).sum()], [(w * z).sum(), (w * z * z).sum() + 1e-3]]) + 1e-9 * np.eye(2)
        step = np.linalg.solve(hess, g)
        a, b = a - step[0], b - step[1]
    p = sigmoid(a + b * z)
    threshold = {}
    for i, kind in enumerate(KINDS):
        mine = x[:, 0] == i
        order = np.argsort(-p[mine])
        s, t = p[mine][order], y[mine][order]
        fine = np.flatnonzero(np.cumsum(t) / np.arange(1, len(t) + 1) >= params.precision) if len(t) else []
        threshold[kind] = max(0.5, float(s[fine[-1]])) if len(fine) else 1.1
    return PIIModel(BoostedTrees.fit(x, y), (float(a), float(b)), threshold)


#: Candidates that are scored at once.
CHUNK = 20_000


def find(raw: bytes, model: PIIModel) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
    """Base spans and all selected spans of a text, in bytes.

    A candidate inside a base span adds nothing and is not scored; one that
    reaches beyond is.  Of overlapping candidates the better scored stays, then
    the earlier, the longer, the kind listed first.
    """
    base = base_spans(raw)
    cover = Cover(base)
    proposed = [c for c in candidates(raw) if not cover.holds(c[0], c[1])]
    kept = []
    for at in range(0, len(proposed), CHUNK):
        part = proposed[at : at + CHUNK]
        score = model.score(np.array([features(raw, *c) for c in part], float))
        kept += [(-float(s), c[0], -c[1], KINDS.index(c[2])) for s, c in zip(score, part) if s >= model.threshold[c[2]]]
    if not kept:
        return base, base
    used, taken = bytearray(len(raw)), []
    for _, a, b, kind in sorted(kept):
        if used.find(1, a, -b) < 0:
            used[a:-b] = b"\1" * (-b - a)
            taken.append((a, -b, KINDS[kind]))
    return base, sorted([*base, *taken], key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def _points(raw: bytes, spans: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    if not spans or raw.isascii():
        return spans
    at = np.concatenate(([0], np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)))
    return [(int(at[a]), int(at[b]), k) for a, b, k in spans]


def _listed(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


_DDL = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"
_ARROW = pa.schema([("doc_id", pa.int64()), *[(f"n_{k}", pa.int64()) for k in BASE_KINDS], ("base_sha256", pa.string()), ("spans", pa.string())])


def personal_data(docs: DataFrame, model: PIIModel) -> DataFrame:
    """Counts and digest of the base spans, and the list of all selected spans."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        cols: dict[str, list] = {n: [] for n in _ARROW.names[1:]}
        for text in batch.column(1):
            raw = (text.as_py() or "").encode()
            base, every = find(raw, sent.value)
            n = Counter(k for _, _, k in base)
            for k in BASE_KINDS:
                cols[f"n_{k}"].append(n[k])
            cols["base_sha256"].append(hashlib.sha256(_listed(_points(raw, base)).encode()).hexdigest())
            cols["spans"].append(_listed(_points(raw, every)))
        return as_batch(cols | {"doc_id": batch.column(0)}, _ARROW)

    return map_batches(docs.selectExpr("cast(doc_id as bigint) doc_id", "text"), kernel, _DDL)


def redact_column(docs: DataFrame, model: PIIModel) -> DataFrame:
    """``docs`` with every selected span of ``text`` replaced by its kind in brackets; nulls stay null."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("string")
    def redact(parts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in parts:
            yield pa.array([None if t is None else redact_text(t, sent.value) for t in texts.to_pylist()], pa.string())
        release_memory()

    return docs.withColumn("text", redact("text"))


def redact_text(text: str, model: PIIModel) -> str:
    raw = text.encode()
    parts, at = [], 0
    for a, b, kind in find(raw, model)[1]:
        if b <= at:
            continue
        if a >= at:
            parts += [raw[at:a], f"[{kind.upper()}]".encode()]
        at = b
    return (b"".join(parts) + raw[at:]).decode() if parts else text
