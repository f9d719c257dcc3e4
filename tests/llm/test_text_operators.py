"""Text operators against brute force, planted cases and edge cases."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pyarrow as pa
from widetrees import _tokenizer_assets
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from widetrees.llm import bpe, catalog, components, decontaminate, langid, licenses, lm, pii, quality_fm, quality_rules, simhash, toxicity

PATH = _tokenizer_assets.path(catalog.TOKENIZER)
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
WORD = re.compile(r"[^\x20\x09-\x0D]+")

LONG = "lorem ipsum dolor sit amet " * 6000
EDGE = [
    (1, ""), (2, None), (3, "   \n\t "), (4, "one"), (5, LONG), (6, "ÉCOLE Straße ñ 日本語 text"), (7, "same words in a row here and there"), (7, "same words in a row here and there"),
    (None, "no id but some words to read"), (8, "\x00\x01 odd   bytes \U0001f600"), (9, "x" * 30000), (10, "a b c d e f g h " * 5),
]


@pytest.fixture(scope="module")
def edge(spark):
    """Edge texts, with a column that clashes with operators' own names."""
    return spark.createDataFrame([(i, t, "en", "s", 0, "clash") for i, t in EDGE], "doc_id long, text string, lang string, source string, n_chars long, score string")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet("/root/testdata/sf0.01/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.read.parquet("/root/testdata/sf0.01/labels.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]


def auc(y, s):
    r = pd.Series(s).rank().to_numpy()
    p, q = int((y == 1).sum()), int((y == 0).sum())
    return (r[y == 1].sum() - p * (p + 1) / 2) / (p * q)


# --- tokens ---


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(PATH), bpe.WordBPE.from_file(PATH)


@settings(max_examples=300, deadline=None)
@given(st.one_of(st.text(max_size=60), st.text("ab'StreNΣς<|>endoftx é0１ \ń", max_size=60)))
def test_tokens_equal_the_library(library, text):
    theirs, ours = library
    ids = theirs.encode(text, add_special_tokens=False).ids
    packed, shown = ours.encode_packed(text)
    assert np.frombuffer(packed, "<u4").tolist() == ids
    assert shown == theirs.decode(ids, skip_special_tokens=False) == ours.decode(ids)


def test_token_query(library, docs, edge, texts):
    theirs, _ = library
    got = {r.doc_id: r for r in bpe.token_digests(docs, PATH).collect()}
    for i, t in texts[:150]:
        ids = theirs.encode(t, add_special_tokens=False).ids
        assert got[i].n_tokens == len(ids) and got[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[i].decoded_sha256 == hashlib.sha256(theirs.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert bpe.token_digests(edge, PATH).count() == len(EDGE)
    back = bpe.decode_ids(bpe.encode_documents(edge, PATH), PATH)
    assert {r.decoded for r in back.collect()} == {r.decoded for r in bpe.encode_documents(edge, PATH).collect()}


def test_long_pretoken_is_encoded_whole(library):
    theirs, ours = library
    assert ours.encode("ing" * 5000).tolist() == theirs.encode("ing" * 5000, add_special_tokens=False).ids


# --- near duplicates ---


def brute_fingerprint(text, size=4):
    w = WORD.findall((text or "").translate(LOW))
    shingles = [" ".join(w[i : i + size]) for i in range(len(w) - size + 1)] or ([" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def groups(items, linked):
    up = list(range(len(items)))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(items)):
        for j in range(i):
            if linked(items[i], items[j]):
                up[find(i)] = find(j)
    return [find(i) for i in range(len(items))]


def test_simhash_query_equals_brute_force(docs, edge, texts):
    for frame, rows in ((docs, texts), (edge, EDGE)):
        prints = [brute_fingerprint(t) for _, t in rows]
        root = groups(prints, lambda a, b: (a ^ b).bit_count() <= 4)
        least = defaultdict(lambda: math.inf)
        for (i, _), r in zip(rows, root):
            least[r] = min(least[r], math.inf if i is None else i)
        want = Counter((i, f"{p:016x}", None if least[r] == math.inf else least[r]) for (i, _), p, r in zip(rows, prints, root))
        got = Counter((r.doc_id, r.fingerprint, r.component_id) for r in simhash.near_duplicate_components(frame).collect())
        assert got == want


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.integers(2, 120))
def test_linking_tree_finds_every_link(seed, n):
    rng = np.random.default_rng(seed)
    base = [int(x) for x in rng.integers(0, 2**63, 5)]
    values = list({base[int(rng.integers(5))] ^ sum(1 << int(b) for b in rng.integers(0, 64, int(rng.integers(0, 6)))) for _ in range(n)})
    tree = simhash.LinkingBKTree(4)
    for v in values:
        tree.add(v)
    want = groups(values, lambda a, b: (a ^ b).bit_count() <= 4)
    got = [tree.find(i) for i in range(len(values))]
    assert len(set(zip(got, want))) == len(set(got)) == len(set(want))


@pytest.mark.parametrize("distinct", [10, 10**6, 10**9, 10**11])
def test_shards_cannot_miss_a_link(distinct):
    blocks, joined = simhash.block_plan(distinct)
    assert sum(w for _, w in blocks) == 64 and len(blocks) - joined == 4
    rng = np.random.default_rng(0)
    for _ in range(20):
        a = int(rng.integers(0, 2**63))
        b = a ^ sum(1 << int(x) for x in rng.choice(64, 4, replace=False))
        keys = [set(simhash._shard_keys(np.array([v], np.uint64), (blocks, joined))[0].tolist()) for v in (a, b)]
        assert keys[0] & keys[1]


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(300)] + [(1000, 1001), (5, 5)], "u long, v long")
    found = {r.node: r.root for r in components.components(edges).collect()}
    assert set(found.values()) == {0, 1000} and len(found) == 301


def test_similar_groups(spark):
    rng = np.random.default_rng(3)
    vocabulary = ["w%d" % i for i in range(3000)]
    make = lambda: [vocabulary[int(i)] for i in rng.integers(0, 3000, 200)]
    rows, truth = [], {}
    for g in range(20):
        base = make()
        for c in range(4):
            w = list(base)
            for k in rng.choice(180, c, replace=False) if c < 3 else []:
                w[int(k)] = "changed"
            rows.append((g * 10 + c, " ".join(w)))
            truth[g * 10 + c] = g
    rows += [(1000 + i, " ".join(make())) for i in range(40)]
    df = spark.createDataFrame(rows + rows[:3], "doc_id long, text string")
    kept = [r.doc_id for r in simhash.keep_one_of_each(df).collect()]
    assert sorted(kept) == [g * 10 for g in range(20)] + [1000 + i for i in range(40)]


def test_similar_pairs_near_the_bound_are_decided_exactly(spark):
    rng = np.random.default_rng(17)
    rows, sets = [], {}
    for g in range(80):
        n = int(rng.integers(300, 1500))
        words = ["w%d" % i for i in rng.integers(0, 50_000, n)]
        shared = round(2 * n * (j := rng.uniform(0.75, 0.85)) / (1 + j))
        other = words[:shared] + ["v%d" % i for i in rng.integers(0, 50_000, n - shared)]
        for c, text in enumerate((words, other)):
            rows.append((2 * g + c, " ".join(text)))
            sets[2 * g + c] = {tuple(text[i : i + 5]) for i in range(n - 4)}
    alike = {g: len(sets[2 * g] & sets[2 * g + 1]) >= 0.8 * len(sets[2 * g] | sets[2 * g + 1]) for g in range(80)}
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in simhash.similar_components(df).collect()}
    assert 20 < sum(alike.values()) < 60
    assert got == {2 * g + c: 2 * g + c * (not alike[g]) for g in range(80) for c in (0, 1)}


def test_no_similar_pair_is_lost_to_crowds_or_radius(spark):
    rng = np.random.default_rng(29)
    rows, pairs = [], []
    crowd = far = 0
    while crowd < 3 or far < 3:
        n, keep = ((60, 54) if crowd < 3 else (9, 8))
        a = ["w%d" % i for i in rng.integers(0, 10**6, n)]
        b = a[:keep] + ["v%d" % i for i in rng.integers(0, 10**6, n - keep)] if n == 60 else a[:keep]
        ha, hb = (simhash.shingle_hashes(" ".join(x).encode(), 5) for x in (a, b))
        assert len(set(ha) & set(hb)) >= 0.8 * len(set(ha) | set(hb))
        la, lb = (simhash.least_shingles(h, 6) for h in (ha, hb))
        if n == 60 and sum(x == y for x, y in zip(la, lb)) == 1:
            crowd += 1
        elif n == 9 and 18 < (simhash.fingerprint(ha) ^ simhash.fingerprint(hb)).bit_count() <= 24:
            far += 1
        else:
            continue
        pairs.append((len(rows), len(rows) + 1))
        rows += [(len(rows), " ".join(a)), (len(rows) + 1, " ".join(b))]
        # One text for each shingle, and so a third member for each shard of the pair.
        rows += [(len(rows) + i, " ".join(a[i : i + 5])) for i in range(n - 4)] if n == 60 else []
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in simhash.similar_components(df, simhash.SimilarParams(crowd=2)).collect()}
    assert [(got[a], got[b]) for a, b in pairs] == [(a, a) for a, _ in pairs]
    assert len(set(got.values())) == len(rows) - len(pairs)


# --- personal data ---


def brute_base(text):
    """Python's own leftmost matching on the code points."""
    out = []
    for kind, pattern in (("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
        for m in re.finditer(pattern, text):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(p) > 255 for p in m[0].split(".")):
                continue
            if kind == "card" and not (12 <= len(d) <= 19 and sum((lambda x: x * 2 - 9 if x > 4 else x * 2)(int(c)) if i % 2 else int(c) for i, c in enumerate(reversed(d))) % 10 == 0):
                continue
            if kind == "phone" and not 9 <= len(d) <= 15:
                continue
            out.append((m.start(), pii.KINDS.index(kind), m.end()))
    return [(a, b, pii.KINDS[k]) for a, k, b in sorted(out)]


@settings(max_examples=400, deadline=None)
@given(st.one_of(st.text("0123456789.@+- ()aZé", max_size=60), st.text("12.4@-+ a", max_size=40)))
def test_base_spans_equal_plain_matching(text):
    raw = text.encode()
    assert pii._points(raw, pii.base_spans(raw)) == brute_base(text)


@pytest.fixture(scope="module")
def pii_model(docs):
    return pii.train(docs)


def test_personal_data_query(docs, edge, texts, pii_model):
    got = {r.doc_id: r for r in pii.personal_data(docs, pii_model).collect()}
    for i, t in texts:
        base = brute_base(t)
        assert got[i].base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, b, k in base).encode()).hexdigest()
        assert got[i].n_email == sum(k == "email" for *_, k in base)
        assert {f"{k}:{a}:{b}" for a, b, k in base} <= set(got[i].spans.split(",")) | {""}
    assert pii.personal_data(edge, pii_model).count() == len(EDGE)


def test_learned_spans(pii_model):
    say = lambda t: {k for *_, k in pii.find(t.encode(), pii_model)[1]}
    assert "secret" in say("and password=e3b3ed3cc8548923d6 then")
    assert "secret" in say('so token = "76ce86d4952db1ee140095c8f6e334d186126d15" ok')
    assert "phone" in say("call (415) 555-0134 now") and "email" in say("mail jane.doe at example dot com today")
    for clean in ("in 1998-2004 and on 2024-05-06", "the total was 120 450 300", "pages 100-120 of the book", "Plain words, nothing else."):
        assert not say(clean), clean


@pytest.mark.parametrize("n", [40, 300, 5000])
def test_long_secrets_are_proposed_whole(n):
    secret = ("aB3dE5fG7h" * (n // 10 + 1))[:n]
    for before, value in (("token=", secret), ("see ", secret), ("see ", secret.upper())):
        raw = f"{before}{value} end".encode()
        got = {(a, b) for a, b, kind in pii.candidates(raw) if kind == "secret"}
        assert (len(before), len(before) + n) in got and max(b for _, b in got) == len(before) + n


def test_long_secret_is_redacted_whole(spark, pii_model):
    df = spark.createDataFrame([(1, "the token=" + "aB3dE5fG7h" * 30 + " was lost")], "doc_id long, text string")
    assert "aB3d" not in pii.redact_column(df, pii_model).first().text


def test_redaction(spark, pii_model):
    df = spark.createDataFrame([(1, "write bob@example.com or 10.0.0.1."), (2, None), (3, "clean")], "doc_id long, text string")
    assert {r.doc_id: r.text for r in pii.redact_column(df, pii_model).collect()} == {1: "write [EMAIL] or [IP].", 2: None, 3: "clean"}


# --- licenses and rules ---


def test_license_query(docs, edge, texts):
    for frame, rows in ((docs, texts), (edge, EDGE)):
        got = Counter((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in licenses.license_scan(frame).collect())
        want = Counter()
        for i, t in rows:
            w, at, found = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(LOW)), [], set()
            for phrase, label in licenses.PHRASES.items():
                p = phrase.split()
                for k in range(len(w) - len(p) + 1):
                    if w[k : k + len(p)] == p:
                        at.append(k)
                        found.add(label)
            want[i, len(w), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(found))] += 1
        assert got == want


def test_long_license_with_a_lost_word(spark):
    mit = "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"
    df = spark.createDataFrame([(1, mit.replace("hereby ", "")), (2, "mit license MIT License cc by nc 4.0"), (3, "any copy of this and that")], "doc_id long, text string")
    got = {r.doc_id: r for r in licenses.license_scan(df).collect()}
    assert got[1].labels == "mit" and got[1].n_base == 0 and 0.7 < got[1].score < 1
    assert (got[2].n_base, got[2].first_word, got[2].last_word, got[2].labels) == (3, 0, 4, "cc-by,cc-by-nc,mit")
    assert got[3].labels == "" and got[3].score == 0


def test_quality_rules_query(docs, labels, edge, texts):
    rules = quality_rules.train(docs, labels)
    assert rules
    for frame, rows in ((docs, texts), (edge, EDGE)):
        got = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in quality_rules.apply(frame, rules).collect())
        want = Counter()
        for i, t in rows:
            t = t or ""
            w, seen, covered = WORD.findall(t), defaultdict(list), set()
            lines = [x for x in t.split("\n") if WORD.search(x)]
            for k in range(len(w) - 7):
                seen[tuple(w[k : k + 8])].append(k)
            for v in seen.values():
                if len(v) > 1:
                    for k in v:
                        covered.update(range(k, k + 8))
            n = len(covered)
            want[i, len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), n, len(w) < 20 or 100 * n > 30 * len(w)] += 1
        assert got == want
    y = {r.doc_id: r.quality for r in labels.collect()}
    kept = {r.doc_id: (r.kept, r.base_failed) for r in quality_rules.apply(docs, rules).collect()}
    good = [kept[i][0] for i in y if y[i] == 1 and i in kept and not kept[i][1]]
    bad = [kept[i][0] for i in y if y[i] == 0 and i in kept]
    assert np.mean(good) > 0.98 and np.mean(bad) < 0.1


# --- language model ---


def test_language_model(docs, edge, texts):
    for frame, rows in ((docs, texts), (edge, EDGE)):
        token, c = [], Counter()
        for i, t in rows:
            w = WORD.findall((t or "").translate(LOW)) + ["\n"]
            held = i is not None and zlib.crc32(str(i).encode()) % 7 == 2
            token.append((i, held, w))
            if not held:
                c.update(w)
        n, v = sum(c.values()), len(c)
        got = defaultdict(list)
        for r in lm.lm_scores(frame).collect():
            got[r.doc_id].append(r)
        for i, held, w in token:
            r = got[i][0]
            assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held, len(w), sum(c[x] > 0 for x in w), n)
            assert r.base_score == pytest.approx(sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w), rel=1e-9)
            assert math.isfinite(r.score) and r.score < 0
        assert sum(map(len, got.values())) == len(rows)
    held = [(r.score, r.base_score) for r in lm.lm_scores(docs).collect() if r.held_out]
    assert sum(s for s, _ in held) > sum(b for _, b in held)


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 2**64 - 1), max_size=50))
def test_packing(values):
    v = np.array(values, np.uint64)
    assert lm.unpack(lm.pack(v)).tolist() == values
    assert lm.unpack_sorted(lm.pack_sorted(np.sort(v))).tolist() == sorted(values)


def test_weights_prefer_what_predicts():
    p2, p1 = lm._level(np.array([0.5, 0.0]), 2, lm._Q2), lm._level(np.array([0.01, 0.01]), 4, lm._Q1)
    cells = (np.array([5, 1]) * lm._Q2 + p2) * lm._Q1 + p1
    w = lm.learn_weights(cells, np.array([1000.0, 1000.0]), 10_000, lm.LMParams())
    assert np.allclose(w.sum(axis=1), 1) and w[5, 2] > 0.8 and w[1, 2] < 0.2 and w[0, 2] == 0


# --- decontamination ---


def test_spaced_seeds(spark, docs, edge, texts):
    bench = spark.read.parquet("/root/testdata/sf0.01/benchmark.parquet")
    flat = lambda t: " " + " ".join(re.findall(r"[^\W_]+", t.lower())) + " "
    items = [(r.item_id, flat(r.text)) for r in bench.collect()]
    want = {i for i, t in texts for _, x in items if x in flat(t)}
    got = {r.doc_id for r in decontaminate.overlapping_pairs(docs, bench).collect()}
    assert got == want
    assert decontaminate.clean_documents(docs, bench).count() == docs.count() - len(want)
    blocks = decontaminate.overlapping_pairs(docs, bench, decontaminate.SeedParams(block_bytes=2000))
    assert {r.doc_id for r in blocks.collect()} == want
    assert decontaminate.overlapping_pairs(edge, bench).count() == 0
    assert decontaminate.overlapping_pairs(docs, bench.limit(0)).count() == 0


def test_substituted_words_are_tolerated(spark):
    item = [f"word{i}" for i in range(40)]
    spoiled = ["odd" if i % 6 == 3 else w for i, w in enumerate(item)]
    half = item[:20]
    rows = [(1, " ".join(["lead"] * 5 + spoiled + ["tail"])), (2, " ".join(half)), (3, " ".join(w for w in reversed(item))), (4, " ".join(item[:6]))]
    got = {r.doc_id for r in decontaminate.overlapping_pairs(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(7, " ".join(item)), (8, "too short")], "item_id long, text string")).collect()}
    assert got == {1, 2}


# --- classifiers ---


def test_quality_score(docs, labels, edge):
    model = quality_fm.train(docs, labels)
    p = quality_fm.score(docs, model).toPandas().merge(labels.toPandas(), on="doc_id")
    h = p[p.held_out]
    assert auc(h.quality.to_numpy(), h.score.to_numpy()) > 0.95 and (h.predicted == h.quality).mean() > 0.93
    e = quality_fm.score(edge, model).toPandas()
    assert len(e) == len(EDGE) and e.score.between(0, 1).all()
    assert quality_fm.score(docs.limit(0), model).count() == 0
    assert set(quality_fm.quality_scores(edge, labels.limit(0)).toPandas().score.round(6)) == {0.5}


def test_sum_of_squares_identity():
    p = quality_fm.FMParams(dims=16, rank=3)
    rng = np.random.default_rng(0)
    m = quality_fm.FactorMachine(p, np.zeros((14, 12)), 0.3, rng.normal(size=40).astype(np.float32), rng.normal(size=(40, 3)).astype(np.float32))
    ids, x = rng.choice(40, 6, replace=False), rng.normal(size=6).astype(np.float32)
    pairs = sum(float(m.factors[ids[i]] @ m.factors[ids[j]]) * x[i] * x[j] for i in range(6) for j in range(i))
    assert m._logits(np.array([0, 6]), ids, x)[0][0] == pytest.approx(0.3 + float(m.linear[ids] @ x) + pairs, abs=1e-4)


def test_language(docs, edge):
    model = langid.train(docs)
    p = langid.predict(docs, model).toPandas().merge(docs.select("doc_id", "lang").toPandas(), on="doc_id")
    h = p[p.held_out]
    assert (h.lang_pred == h.lang).mean() > 0.97
    e = {r.doc_id: r for r in langid.predict(edge, model).collect()}
    assert e[1].lang_pred == e[2].lang_pred == e[3].lang_pred == "und" and e[6].lang_pred in model.langs
    assert langid.predict(edge, model).count() == len(EDGE)
    assert {r.lang_pred for r in langid.languages(edge.limit(0).unionByName(edge).where("false")).collect()} == set()


def test_mixed_text_is_cut_into_spans(docs):
    model, by = langid.train(docs), {}
    for r in docs.where("length(text) > 600").select("lang", "text").collect():
        by.setdefault(r.lang, r.text[:500])
    mixed = docs.sparkSession.createDataFrame([(1, by["en"] + " " + by["de"])], "doc_id long, text string")
    spans = langid.predict(mixed, model, with_spans=True).first().spans
    assert {s.lang for s in spans} >= {"en", "de"} and spans[0].lang == "en" and spans[-1].lang == "de"


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 30), st.floats(0.5, 8))
def test_path_shortcut_is_exact(seed, n, switch):
    s = np.random.default_rng(seed).normal(size=(n, 3)).astype(np.float32)
    path, _ = langid.best_paths(s, np.array([0, n]), switch)
    worth = lambda q: float(sum(s[t, q[t]] for t in range(n)) - switch * (np.diff(q) != 0).sum())
    assert worth(path) == pytest.approx(worth(langid.viterbi(s, switch)), abs=1e-4)


def test_toxicity(spark, edge):
    # The smaller tables hold out some six toxic texts; this one holds out a hundred.
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.train(docs, labels)
    p = toxicity.score(docs, model).toPandas().merge(labels.toPandas(), on="doc_id")
    h = p[p.held_out]
    assert auc(h.toxic.to_numpy(), h.score.to_numpy()) > 0.9 and (h[h.toxic == 0].predicted == 0).mean() > 0.99
    e = toxicity.score(edge, model).toPandas()
    assert len(e) == len(EDGE) and e.score.between(0, 1).all()
    assert set(toxicity.toxicity_scores(edge, labels.limit(0)).toPandas().score < 0.01) == {True}
    for seen, meant in (("1d10t", "idiot"), ("l0ser", "loser"), ("m.o.r.o.n", "moron"), ("stuuuupid", "stupid"), ("cl*wn", "clown")):
        assert toxicity.restore(seen, model.chars, model.params) == meant
    base = "the thing and of it as then on for that was in to be " * 2
    rows = [(1, base), (2, base + "1d10t l0ser"), (3, base + " i d i o t and m o r o n"), (4, base + "2024-05-06 ab12cd34 user1@mail2.example.com")]
    got = {r.doc_id: r.predicted for r in toxicity.score(spark.createDataFrame(rows, "doc_id long, text string"), model).collect()}
    assert got == {1: 0, 2: 1, 3: 1, 4: 0}


def test_toxicity_learns_from_every_label(spark):
    docs = spark.range(-3, 30_000).selectExpr("id doc_id", "case when id % 4 = 0 then 'you zorgle of it' when id % 4 = 1 then null else concat('the sea ', id % 7) end text")
    docs = docs.unionByName(docs.where("doc_id < 10")).unionByName(docs.limit(5).selectExpr("cast(null as bigint) doc_id", "text"))
    labels = spark.range(-3, 30_000).where("id % 10 <> 9").selectExpr("id doc_id", "int(id % 4 = 0) toxic")
    model = toxicity.train(docs, labels.unionByName(spark.createDataFrame([(12, None), (None, 1)], "doc_id long, toxic int")))
    want = labels.where("crc32(cast(doc_id as string)) % 5 <> 0")
    assert model.learned == (want.where("toxic = 1").count(), want.count())
    assert model.learned[1] > 20_000
    got = {r.doc_id: r.predicted for r in toxicity.score(spark.createDataFrame([(1, "a zorgle"), (2, "the sea")], "doc_id long, text string"), model).collect()}
    assert got == {1: 1, 2: 0}


@pytest.fixture(scope="module")
def tox_model(spark):
    return toxicity.train(*(spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels")))


def test_thinly_disguised_words_reach_the_lexicon(spark, tox_model):
    base = "the thing and of it as then on for that was in to be " * 2
    words = ["stu.pid", "st-upid", "st.up.id", "m.o.ron", "i.di.ot", "iddiot", "stuupiid", "st up id", "stu\u2019pid", "m o ron", "st\u200bupid"]
    plain = ["well-known", "all will see too good", "don't", "www.example.com/of-the/this", "as she is in it", "class-room", "2024-05-06", "he said so to us"]
    rows = [(i, base + w) for i, w in enumerate(words + plain)]
    got = {r.doc_id: r.score for r in toxicity.score(spark.createDataFrame([(-1, base), *rows], "doc_id long, text string"), tox_model).collect()}
    assert [w for i, w in enumerate(words + plain) if got[i] > got[-1] + 1e-9] == words


# --- the pipeline ---


def test_pipeline(spark):
    import corpus_pipeline as pipeline

    folder = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    sizes = [docs.count()]
    for name, stage in pipeline.STAGES[:-1]:
        out = stage(spark, docs, folder)
        assert out.columns == docs.columns, name
        docs = spark.createDataFrame(out.collect(), out.schema)
        sizes.append(docs.count())
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] == sizes[-2] > 0
    assert docs.select("doc_id").distinct().count() == docs.count()
    assert not any(brute_base(r.text) for r in docs.collect())
    last = pipeline.run(spark, folder).toPandas()
    assert set(last.doc_id) == {r.doc_id for r in docs.collect()} and (last.n_tokens >= 0).all()


def test_pipeline_stages_take_edge_rows(spark, edge):
    import corpus_pipeline as pipeline

    docs = edge.select("doc_id", "text", "lang", "source", "n_chars")
    for name, stage in pipeline.STAGES:
        assert stage(spark, docs.limit(0), "/root/testdata/sf0.001").count() == 0, name
        assert 0 < stage(spark, docs, "/root/testdata/sf0.001").count() <= len(EDGE), name


def test_pipeline_stages_bound_what_a_worker_holds(spark, edge):
    import corpus_pipeline as pipeline

    def sizes(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.nbytes])], ["n"])

    texts = spark.range(0, 400, 1, 1).select(F.repeat(F.lit("x"), 100_000).alias("text"))
    bound = "spark.sql.execution.arrow.maxBytesPerBatch"
    for name, stage in pipeline.STAGES:
        spark.conf.unset(bound)
        out = stage(spark, edge.select("doc_id", "text", "lang", "source", "n_chars"), "/root/testdata/sf0.001")
        assert max(r.n for r in texts.mapInArrow(sizes, "n long").collect()) < 6 << 20, name
        # A text goes to the worker as it lies in Arrow, without a copy in pandas.
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert not re.search(r"ArrowEvalPython.*, 20[04]$", plan, re.M), name
