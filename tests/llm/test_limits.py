"""Limits: every code point, long and repeated texts, ties, empty tables, clashing columns, sizes that must not matter."""

import itertools
import re
import time
import tracemalloc
from collections import Counter

import numpy as np
import pyarrow as pa
from widetrees import _tokenizer_assets
import pytest
from hypothesis import example, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from widetrees.llm import bpe, catalog, decontaminate, langid, licenses, lm, pii, quality_fm, quality_rules, simhash, toxicity
from widetrees.llm.common import kept, release_memory, text_blocks, tidy

SF = "/root/testdata/sf0.01"
PATH = _tokenizer_assets.path(catalog.TOKENIZER)


@pytest.fixture(scope="module")
def tables(spark):
    return {t: spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels", "benchmark")}


# --- tokens ---


@pytest.fixture(scope="module")
def coders():
    theirs, ours = Tokenizer.from_file(PATH), bpe.WordBPE.from_file(PATH)
    return lambda text: (theirs.encode(text, add_special_tokens=False).ids, ours.encode(text).tolist())


def test_every_code_point_is_classed_as_the_library_does(coders):
    points = [c for c in range(0x110000) if not 0xD800 <= c < 0xE000 and (c < 0x40000 or 0xE0000 <= c < 0xE0400)]
    wrong = []
    for at in range(0, len(points), 128):
        part = points[at : at + 128]
        a, b = coders(" ".join(f":{chr(c)}a" for c in part))
        wrong += part if a != b else []
    assert not wrong


@pytest.mark.parametrize("text", [":\U000323b0", "ạ࣊", "ạ࣓́", "\U00011935\U00011930", "\U00010d50\U00016ea0ᲉꟋ", "ΣΣ ΑΣ", "é࢘"])
def test_young_characters(coders, text):
    a, b = coders(text)
    assert a == b


# --- personal data ---


@settings(max_examples=500, deadline=None)
@given(st.text("aAtTdDoOmM 0159.@-_=:()[]+key\"KEYpwdPASSWORD", max_size=60))
@example("PASSWORD: hunterhunter")
@example("PWD=abcdefghijkl")
@example("jane.doe AT example.com")
@example("ab:cd:ef:ab:cd:ef:ab:cd")
def test_filter_lets_every_proposal_pass(text):
    raw = text.encode()
    proposed = any((kind != "secret" or pattern.groups or any(48 <= c < 58 for c in m[0])) for kind, pattern in pii.GENERATORS for m in pattern.finditer(raw))
    assert bool(pii.candidates(raw)) == proposed


@pytest.fixture(scope="module")
def pii_model():
    x, y = pii._generated_rows(pii.PIIParams())
    return pii.fit(np.array(x, float), np.array(y, float))


def test_many_spans_in_one_text(pii_model):
    for text in ("call 415-555-0134 or 10.0.0.1 ab@cd.ef " * 20_000, "x" * 200_000, "a.b at " * 30_000, "at at at " * 20_000):
        began = time.perf_counter()
        base, every = pii.find(text.encode(), pii_model)
        assert set(base) <= set(every)
        assert time.perf_counter() - began < 30


def test_long_local_parts_are_proposed_whole():
    raw = ("x" * 300 + ".doe at example.com").encode()
    assert (0, len(raw), "email") in pii.candidates(raw)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 40), st.integers(1, 9)), max_size=12), st.integers(0, 40), st.integers(1, 9))
def test_cover(spans, a, n):
    spans = sorted((s, s + k, "x") for s, k in spans)
    cover = pii.Cover(spans)
    assert cover.meets(a, a + n) == any(s < a + n and a < e for s, e, _ in spans)
    assert cover.holds(a, a + n) == any(s <= a and a + n <= e for s, e, _ in spans)


# --- toxicity ---


@pytest.fixture(scope="module")
def tox_model(spark):
    return toxicity.train(*(spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels")))


def test_letters_of_other_alphabets(spark, tox_model):
    base = "the thing and of it as then on for that was in to be " * 2
    words = ["ídiot", "ｍｏｒｏｎ", "mоrоn", "stüpïd", "íd́íót", "\U0001d426\U0001d428\U0001d42b\U0001d428\U0001d427"]
    plain = ["école", "мороз и солнце", "straße", "日本語", "stüpf", "stüpfen"]
    rows = [(-1, base), *((i, base + w) for i, w in enumerate(words + plain))]
    got = {r.doc_id: r.score for r in toxicity.score(spark.createDataFrame(rows, "doc_id long, text string"), tox_model).collect()}
    assert [w for i, w in enumerate(words + plain) if got[i] > got[-1] + 1e-9] == words


def test_words_are_looked_for_at_the_length_of_the_longest_entry():
    word = "abcdefghijklmnopqrstuvwxyz"
    features, n = [b"", word.encode(), *[b"w%d" % i for i in range(9)]], np.array([0.0, 50, *[0] * 9])
    lexicon, _ = toxicity._lexicon(features, n, np.zeros(11), 60.0, 60.0, toxicity.ToxParams())
    model = toxicity.ToxModel(toxicity.ToxParams(), [lexicon] * 3, toxicity.CharModel([word], [1.0]), np.zeros(4))
    assert lexicon.longest == 26
    for seen in (".".join(word), " ".join(word)):
        block = next(text_blocks(pa.array([f"so {seen} it is"])))
        assert toxicity.Evidence(model).of(block, lexicon)[0, 0] > 0


# --- licenses ---


def test_whole_licenses_and_scrambled_ones(spark):
    long = [(t, label) for t, label in licenses.TEMPLATES.items() if len(t) > 400]
    assert len(long) >= 6
    rng, rows = np.random.default_rng(5), []
    for i, (text, _) in enumerate(long):
        w = text.split()
        lost = [x for k, x in enumerate(w) if k % 23 != 11]
        pieces = [w[k : k + 2] for k in range(0, len(w), 2)]
        swapped = list(itertools.chain.from_iterable(itertools.chain.from_iterable(zip(pieces[1::2], pieces[::2]))))
        mixed = list(itertools.chain.from_iterable(pieces[k] for k in rng.permutation(len(pieces))))
        rows += [(10 * i + k, " ".join(x)) for k, x in enumerate((w, lost, mixed, swapped))]
    found = licenses.spans(spark.createDataFrame(rows, "doc_id long, text string").select("doc_id", "text"))
    rid = {r.rid: r.doc_id for r in spark.createDataFrame(rows, "doc_id long, text string").selectExpr("xxhash64(doc_id, text) rid", "doc_id").collect()}
    first = len(licenses.PHRASES) + len(licenses.TEMPLATES) - len(long)
    whole = {(rid[r.rid], r.tid - first) for r in found.collect() if r.tid >= first}
    for i in range(len(long)):
        assert (10 * i, i) in whole and (10 * i + 1, i) in whole, long[i][0][:40]
        assert (10 * i + 2, i) not in whole and (10 * i + 3, i) not in whole, long[i][0][:40]


# --- language model ---


def test_levels_of_the_exchange_do_not_matter(tables):
    want = None
    for change in ({}, {"bundle_bytes": 20_000}, {"bundle_bytes": 20_000, "radix": 4}):
        got = sorted((r.doc_id, r.n_known, r.train_tokens, round(r.base_score, 6), round(r.score, 6)) for r in lm.lm_scores(tables["documents"], lm.LMParams(**change)).collect())
        want = want or got
        assert got == want


@pytest.mark.parametrize("bundles", [1, 2, 255, 256, 257, 10**5, 10**8])
def test_exchange_grows_in_proportion(bundles):
    x = lm.Exchange.plan(bundles, 256)
    assert x.radix <= 256 and x.radix**x.levels >= bundles and x.levels == max(1, int(np.ceil(np.log(bundles) / np.log(256) - 1e-9)))


# --- decontamination ---


def spotted(items, text, **change):
    index = decontaminate.SeedIndex.build(list(enumerate(items)), decontaminate.SeedParams(**change))
    return [x[1:] for block in text_blocks(pa.array([text])) for x in index.overlaps(block)]


@pytest.mark.parametrize("item,text,want", [
    ("spam " * 2000, "spam " * 200_000, (0, 0, 2000, 2000)),
    ("spam " * 2000, "x " + "spam " * 200_000, (0, 1, 2000, 2000)),
    (" ".join(f"w{i % 50}" for i in range(2000)), " ".join(f"w{i % 50}" for i in range(200_000)), (0, 0, 2000, 2000)),
])
def test_repeated_words_give_the_first_place_in_seconds(item, text, want):
    began = time.perf_counter()
    assert spotted([item], text) == [want]
    assert time.perf_counter() - began < 40


def test_first_of_equal_places():
    item = " ".join(f"w{i}" for i in range(15))
    assert spotted([item], f"a {item} b c {item} d {item}") == [(0, 1, 15, 15)]
    assert spotted([item, item], item) == [(0, 0, 15, 15)]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 300), min_size=1, max_size=200, unique=True), st.lists(st.integers(0, 60), min_size=1, max_size=60, unique=True))
def test_differences(a, b):
    assert decontaminate.differences(np.array(a), np.array(b)).tolist() == sorted({x - y for x in a for y in b})


@pytest.mark.parametrize("n", range(5, 20))
def test_short_items_with_substitutions(n):
    item = [f"q{i}" for i in range(n)]
    for gone in itertools.combinations(range(n), n - int(np.ceil(0.8 * n))):
        copy = " ".join("zz" if i in gone else w for i, w in enumerate(item))
        index = decontaminate.SeedIndex.build([(0, " ".join(item))], decontaminate.SeedParams())
        words = decontaminate.word_hashes(next(text_blocks(pa.array([copy]))))[0]
        assert bool(spotted([" ".join(item)], f"pre pre {copy} post")) == bool(index.verify(words, index.items[0], 0))


def test_tolerant_matches_equal_every_alignment(spark, tables):
    """Rows of the query against verification at every shift, over small tables with spoiled copies."""
    params, rng = decontaminate.SeedParams(), np.random.default_rng(8)
    items = [(r.item_id, re.findall(r"[0-9a-z\x80-\U0010ffff]+", r.text.lower())) for r in tables["benchmark"].limit(12).collect()]
    texts = [r.text or "" for r in tables["documents"].where("length(text) < 900").limit(40).collect()]
    rows = []
    for i, t in enumerate(texts):
        w = list(items[i % len(items)][1][: int(rng.integers(8, 60))])
        for k in range(3, len(w), int(rng.integers(5, 12))):
            w[k] = "spoiled"
        rows.append((i, t if i % 3 == 0 else f"{t} {' '.join(w)} {t[:50]}"))
    index = decontaminate.SeedIndex.build([(i, " ".join(w)) for i, w in items], params)
    want = set()
    for d, t in rows:
        words = decontaminate.word_hashes(next(text_blocks(pa.array([t.lower()]))))[0]
        for item, i in zip(index.items, index.ids):
            found = [v for s in range(-len(item), len(words)) if (v := index.verify(words, item, s))]
            if found:
                want.add((d, i, *min(found, key=lambda v: (-v[2], v[0]))))
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in items], "item_id long, text string")
    got = {tuple(r) for r in decontaminate.overlapping_pairs(spark.createDataFrame(rows, "doc_id long, text string"), bench).collect()}
    assert len(want) > 15 and got == want


def test_equal_items_meet_before_blocks_are_cut(spark):
    item = " ".join(f"word{i}" for i in range(30))
    bench = spark.createDataFrame([(i, item.upper() + "." * i) for i in range(9, 0, -1)], "item_id long, text string")
    docs = spark.createDataFrame([(1, f"see {item} end")], "doc_id long, text string")
    got = decontaminate.overlapping_pairs(docs, bench, decontaminate.SeedParams(block_bytes=100)).collect()
    assert [tuple(r) for r in got] == [(1, 1, 1, 30, 30)]


# --- near copies ---


def similar_pairs(rows, least=0.8):
    """All pairs of exact similarity ``least`` or more, by shared shingles."""
    sets = {i: set(simhash.shingle_hashes((t or "").encode(), 5).tolist()) for i, t in rows}
    met, where = Counter(), {}
    for i, s in sets.items():
        for h in s:
            where.setdefault(h, []).append(i)
    for ids in where.values():
        if len(ids) < 400:
            met.update(itertools.combinations(sorted(ids), 2))
    return [(a, b) for (a, b), n in met.items() if n >= least * (len(sets[a]) + len(sets[b]) - n)]


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01"])
def test_similar_pairs_are_found_whatever_the_crowd(spark, sf):
    docs = spark.read.parquet(f"/root/testdata/{sf}/documents.parquet")
    found = {c: {r.doc_id: r.component_id for r in simhash.similar_components(docs, simhash.SimilarParams(crowd=c)).collect()} for c in (8, 10**9)}
    assert found[8] == found[10**9]
    pairs = similar_pairs([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()])
    assert len(pairs) > 5 and all(found[8][a] == found[8][b] for a, b in pairs)


# --- quality ---


def test_declared_length_is_learned(spark):
    rng = np.random.default_rng(2)
    rows = []
    for i in range(1600):
        text = " ".join("w%d" % k for k in rng.integers(0, 40, 30))
        bad = i % 2
        rows.append((i, text, len(text) // 2 if bad else len(text), 1 - bad))
    df = spark.createDataFrame(rows, "doc_id long, text string, n_chars long, quality int")
    model = quality_fm.train(df.drop("quality"), df.select("doc_id", "quality"))
    same = "w1 w2 w3 w4 w5 " * 6
    probe = spark.createDataFrame([(1, same, len(same)), (2, same, len(same) // 2)], "doc_id long, text string, n_chars long")
    score = {r.doc_id: r.score for r in quality_fm.score(probe, model).collect()}
    assert score[1] > 0.8 and score[2] < 0.2
    # A state that no fitted row has adds nothing at all.
    assert not model.factors[-quality_fm.META + 3].any() and model.linear[-quality_fm.META + 3] == 0


# --- empty tables and clashing columns, for every query's operator ---


def runs(docs, labels, benchmark):
    return {
        "op1": lambda d: quality_fm.quality_scores(d, labels), "op2": langid.languages, "op3": lambda d: toxicity.toxicity_scores(d, labels), "op4": simhash.near_duplicate_components,
        "op5": lambda d: pii.personal_data(d, pii.train(d)), "op6": licenses.license_scan, "op7": lambda d: bpe.token_digests(d, PATH), "op8": lm.lm_scores,
        "op9": lambda d: decontaminate.overlapping_pairs(d, benchmark), "op10": lambda d: quality_rules.quality_rules(d, labels), "keep": simhash.keep_one_of_each,
        "clean": lambda d: decontaminate.clean_documents(d, benchmark),
    }


@pytest.mark.parametrize("name", ["op1", "op2", "op3", "op4", "op5", "op6", "op7", "op8", "op9", "op10", "keep", "clean"])
def test_empty_and_clashing(spark, tables, name):
    run = runs(*(tables[t] for t in ("documents", "labels", "benchmark")))[name]
    assert run(tables["documents"].limit(0)).count() == 0
    small = tables["documents"].where("doc_id < 60")
    clashing = small
    for c in ("score", "predicted", "held_out", "y", "h", "k", "fp", "node", "root", "row_key", "_row_key", "id_key", "component_id", "rid", "w", "label", "start", "base", "half", "n_words", "kept", "rule", "spans", "_w", "bundle", "held", "item_id", "labels"):
        clashing = clashing.withColumn(c, F.lit("clash"))
    plain, other = ([tuple(r[c] for c in small.columns) if name in ("keep", "clean") else tuple(r) for r in run(d).collect()] for d in (small, clashing))
    assert Counter(map(repr, plain)) == Counter(map(repr, other))


# --- memory of a Python worker ---


def peak(run) -> int:
    tracemalloc.start()
    try:
        run()
        return tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()


def test_a_tokenizer_is_kept_for_tasks_that_need_it_and_for_no_others():
    one = bpe.loaded(PATH)
    one.encode("so it is")
    inside = list(tidy(lambda batches: (bpe.loaded(b) for b in batches), PATH)([PATH, PATH]))
    assert inside == [one, one] and bpe.loaded(PATH) is one
    began = tidy(lambda batches: iter(batches))([1, 2])
    next(began)
    assert kept(PATH, lambda: None) is None
    began.close()
    again = bpe.loaded(PATH)
    release_memory()
    assert bpe.loaded(PATH) is not again
    release_memory()


def test_scoring_a_batch_of_texts_takes_little_memory(spark, tables):
    model = toxicity.train(tables["documents"], tables["labels"])
    column = tables["documents"].select("text").toArrow().column(0).combine_chunks()
    texts = pa.concat_arrays([column.chunk(0) if isinstance(column, pa.ChunkedArray) else column] * 2)
    assert texts.nbytes > 2 << 20
    evidence, lexicon = toxicity.Evidence(model), model.lexicons[2]
    whole = np.concatenate([evidence.of(b, lexicon) for b in text_blocks(texts)])
    assert np.array_equal(evidence.over(texts, lexicon), whole)
    longest = max(len((t or "").encode()) for t in column.to_pylist())
    assert peak(lambda: evidence.over(texts, lexicon)) < texts.nbytes + 150 * max(toxicity.BLOCK, longest)


def test_decontamination_of_a_batch_of_texts_takes_little_memory(spark, tables):
    rows = [(r.item_id, r.text.lower()) for r in tables["benchmark"].collect()]
    index = decontaminate.SeedIndex.build(rows, decontaminate.SeedParams())
    sent = type("Sent", (), {"value": index})()
    texts = pa.array(["so it is said in a few plain words " * 20] * 5_000)
    assert texts.nbytes > 3 << 20
    clean = decontaminate._clean(sent).func
    assert peak(lambda: list(clean(iter([texts])))) < texts.nbytes + 150 * decontaminate.BLOCK
