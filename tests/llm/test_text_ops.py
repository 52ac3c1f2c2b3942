"""Line dedup, near duplicates, toxicity, quality, media, pages, shards and mixing against brute force."""

import hashlib
import io
import json
import math
import random
import wave
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from netquantiles.llm import queries as Q
from netquantiles.llm import toxicity
from netquantiles.llm.html_text import default_tree, extract_pages, main_text
from netquantiles.llm.line_dedup import drop_common_lines
from netquantiles.llm.media import fingerprints, media_columns, spectral_peaks
from netquantiles.llm.mixing import WEIGHTS, mix_documents, mix_plan, source_rates
from netquantiles.llm.near_dup import MARGIN, band_codes, components, confirmed, drop_near_duplicates, near_duplicates, shingle_set, similarity_sketches
from netquantiles.llm.quality import chunk_ranges, compression_verdict, judge, keep_good, repeated_words
from netquantiles.llm.sharding import place_arcs, shard_documents
from netquantiles.llm.toxicity import COMMON, PAIR_DISCOUNT, WORD_DISCOUNT, TwoClassModel, fit_logistic, fit_model, neighbour_counts, toxicity_scores, words_of
from tests.conftest import SMALL

WS = " \t\n\x0b\f\r"
ODD_TEXTS = [None, "", " ", "\n", "one", "x" * 50_000, "a\n" * 3000, "　wide　", "tab\tand\x0bvt"]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "lang", None if i % 3 else "s", 1, "kept?") for i, t in enumerate(ODD_TEXTS)] + [(None, "null id text", None, None, None, None), (4, "one", "lang", "s", 1, "twice"), (4, "one", "lang", "s", 1, "twice")]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, kept string")


# -- line dedup ------------------------------------------------------------------------------------------------


def brute_lines(rows, min_chars=20, min_docs=3):
    key = lambda line: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in line.strip(WS))
    holders = defaultdict(set)
    for i, text in rows:
        for line in (text or "").split("\n"):
            if i is not None and len(key(line)) >= min_chars:
                holders[key(line)].add(i)
    common = {k: max(v) for k, v in holders.items() if len(v) >= min_docs}
    out = []
    for i, text in rows:
        lines = (text or "").split("\n")
        kept = [line for line in lines if i is None or key(line) not in common or common[key(line)] == i]
        out.append((i, len(lines), len(lines) - len(kept), "\n".join(kept)))
    return sorted(out, key=str)


def lines_of(df):
    return sorted(((r["doc_id"], r["line_dedup"]["n_lines"], r["line_dedup"]["n_dropped"], r["text"]) for r in drop_common_lines(df).collect()), key=str)


def test_lines_match_brute_force(spark):
    rnd = random.Random(3)
    pool = ["Shared line number %d of the corpus" % i for i in range(6)] + ["short", "", "  SHARED line number 1 of the corpus\t", "Ünïcode line ÄÖÜ that is long enough"]
    rows = [(i, "\n".join(rnd.choice(pool) for _ in range(rnd.randint(1, 9)))) for i in range(60)] + [(None, "Shared line number 1 of the corpus"), (7, "Shared line number 2 of the corpus\nx")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert lines_of(df) == brute_lines(rows)


def test_lines_of_odd_rows(spark, odd):
    rows = [(r["doc_id"], r["text"]) for r in odd.collect()]
    got = drop_common_lines(odd)
    assert got.columns == [*odd.columns, "line_dedup"] and lines_of(odd) == brute_lines(rows)
    assert drop_common_lines(odd.limit(0)).count() == 0


# -- near duplicates -------------------------------------------------------------------------------------------


def brute_components(rows, width, threshold=80):
    sets = defaultdict(list)
    for i, text in rows:
        if i is not None:
            sets[i].append(shingle_set(text or "", width))
    ids = sorted(sets)
    up = {i: i for i in ids}

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            for s in sets[a]:
                for t in sets[b]:
                    shared = len(s & t)
                    if s and t and 100 * shared >= threshold * (len(s) + len(t) - shared):
                        u, v = sorted((find(a), find(b)))
                        up[v] = u
    return {i: find(i) for i in ids}


def near_of(df, width):
    return {(r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in near_duplicates(df, width=width).collect()}


@pytest.mark.parametrize("width", [2, 5])
def test_components_match_brute_force(spark, width):
    rnd = random.Random(width)
    words = ["w%d" % i for i in range(400)]
    base = [[rnd.choice(words) for _ in range(rnd.randint(1, 120))] for _ in range(25)]
    rows = []
    for text in base:
        for _ in range(rnd.choice([1, 1, 2, 12])):
            copy = list(text)
            for _ in range(rnd.randint(0, max(1, len(copy) // 12))):
                copy[rnd.randrange(len(copy))] = rnd.choice(words)
            rows.append((len(rows), " ".join(copy)))
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    want = brute_components(rows, width)
    texts = dict(rows)
    assert near_of(df, width) == {(i, len(shingle_set(texts[i], width)), c, i == c) for i, c in want.items()}


def test_chain_of_near_copies_is_one_component(spark):
    """Neighbours are near, ends are not: links must be found along the chain."""
    words = [f"t{i}" for i in range(400)]
    rows = [(i, " ".join(words[4 * i : 4 * i + 100])) for i in range(60)]
    got = {r[2] for r in near_of(spark.createDataFrame(rows, "doc_id bigint, text string"), 2)}
    assert got == {0}


def test_near_duplicates_of_odd_rows(spark, odd):
    got = near_duplicates(odd, width=2).collect()
    assert len(got) == odd.count()
    by = {(r["doc_id"], r["component_id"], r["n_shingles"], r["kept"]) for r in got}
    assert (0, 0, 0, True) in by and (1, 1, 0, True) in by and (4, 4, 1, True) in by and (None, None, 2, True) in by
    assert drop_near_duplicates(odd).columns == odd.columns
    assert near_duplicates(odd.limit(0)).count() == 0


def test_sketches_fill_and_estimate():
    rng = np.random.default_rng(0)
    pool = rng.integers(0, 2**64, 1000, np.uint64)
    a, b = np.unique(pool[:900]), np.unique(pool[100:])
    rows = similarity_sketches([a, b, a[:1], a[:3]])
    assert (rows < np.iinfo(np.uint64).max).all()
    assert abs((rows[0] == rows[1]).mean() - 0.8) < 0.12


def test_components_follow_long_paths(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(100, 140)] + [(7, 9), (9, 8)], "a bigint, b bigint")
    got = {r["id"]: r["label"] for r in components(edges).collect()}
    assert got == {**{i: 100 for i in range(100, 141)}, 7: 7, 8: 7, 9: 7}


def test_written_tables_can_be_cleared(spark):
    from netquantiles.llm.base import checkpointed, clear_tables

    kept = checkpointed(spark.range(10))
    assert kept.count() == 10
    assert clear_tables(spark) and not clear_tables(spark)


def test_folds_are_confirmed_on_full_sets(spark):
    docs = [(i, f"the same set of words {'again ' * (i % 3)}") for i in range(20)] + [(90, "quite another set of words")]
    df = spark.createDataFrame(docs, "id bigint, text string")
    pairs = spark.createDataFrame([(0, 3), (1, 2), (0, 90)], "a bigint, b bigint")
    assert sorted(map(tuple, confirmed(pairs, df, 2, 80).collect())) == [(0, 3)] + [(1, 2)] * (len(shingle_set(docs[1][1], 2) & shingle_set(docs[2][1], 2)) * 5 >= 4 * len(shingle_set(docs[1][1], 2) | shingle_set(docs[2][1], 2)))
    both = [sorted(map(tuple, near_duplicates(df, "id", width=2, fold=f).collect())) for f in (True, False)]
    assert both[0] == both[1]


@pytest.mark.parametrize("size", [6, 30, 200, 2000])
def test_sketches_find_links_at_the_threshold(size):
    rnd = np.random.default_rng(size)
    tried = found = 0
    for _ in range(150):
        shared = rnd.integers(0, 1 << 63, -(-4 * size // 5), np.uint64)
        ends = rnd.integers(0, 1 << 63, size - len(shared), np.uint64)
        half = len(ends) // 2
        a, b = (np.unique(np.concatenate([shared, x])) for x in (ends[:half], ends[half:]))
        tried += 1
        rows = similarity_sketches([a, b])
        bands = band_codes(rows)
        found += bool((bands[0] == bands[1]).any()) and (rows[0] == rows[1]).mean() >= 0.8 - MARGIN
    assert found == tried


# -- toxicity --------------------------------------------------------------------------------------------------


def test_toxicity_learns_words(spark):
    rnd = random.Random(5)
    syllables = ["ta", "lo", "mi", "re", "su", "ne", "ko"]
    plain = lambda: "".join(rnd.choice(syllables) for _ in range(rnd.randint(1, 3)))
    docs, labels = [], []
    for i in range(600):
        bad = i % 5 == 0
        words = [plain() for _ in range(rnd.randint(20, 60))]
        if bad:
            for _ in range(4):
                words.insert(rnd.randrange(len(words)), rnd.choice(["gruk", "zorp", "snib"]))
        docs.append((i, " ".join(words)))
        labels.append((i, int(bad)))
    got = {r["doc_id"]: r for r in toxicity_scores(spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(labels, "doc_id bigint, toxic int")).collect()}
    held = [i for i, _ in docs if zlib.crc32(str(i).encode()) % 4 == 2]
    assert all(got[i]["held_out"] == (i in set(held)) for i, _ in docs)
    right = sum(got[i]["predicted"] == labels[i][1] for i in held)
    assert right >= 0.95 * len(held) and all(0 <= got[i]["score"] <= 1 for i in held)


def test_toxicity_of_odd_rows(spark, odd):
    labels = spark.createDataFrame([(0, 1), (1, 0), (4, None), (None, 1), (5, 7)], "doc_id bigint, toxic int")
    got = toxicity_scores(odd, labels).collect()
    assert len(got) == odd.count() and all(0 <= r["score"] <= 1 for r in got)
    assert toxicity_scores(odd, labels.limit(0)).count() == odd.count()
    assert toxicity_scores(odd.limit(0), labels).count() == 0


def test_every_labelled_document_teaches(spark, monkeypatch):
    docs = [(i, f"{text} {i}", y) for i, (text, y) in enumerate((t, int(i % 10 == 1)) for i, (t, _) in enumerate(invented_docs(400)))]
    table = spark.createDataFrame(docs, "id bigint, text string, y int")
    counted, fitted = [], []
    monkeypatch.setattr(toxicity, "neighbour_counts", lambda taught, *more: counted.append(taught.count()) or neighbour_counts(taught, *more))
    monkeypatch.setattr(toxicity, "fit_logistic", lambda x, y, w: fitted.append(len(y)) or fit_logistic(x, y, w))
    toxicity.fit_toxicity(table.select("id", "text"), table.select("id", "y"))
    assert sum(counted) + sum(fitted) == len(docs) and fitted[0] > 0


def test_counts_in_groups_are_means_over_them(spark):
    docs = invented_docs(60) + [("vile vile sun", 1)]
    table = spark.createDataFrame(docs, "text string, y int")
    group = F.pmod(F.xxhash64(F.lit(5), "text"), F.lit(3)).cast("int")
    dealt = [(r["text"], r["g"]) for r in table.where("y = 0").withColumn("g", group).collect()]
    parts = [brute_counts([(t, 0) for t, g in dealt if g == i]) for i in range(3)]
    toxic = brute_counts([d for d in docs if d[1]])
    got = {(r["before"], r["word"]): (r["c0"], r["c1"], r["k0"]) for r in neighbour_counts(table, 3).collect()}
    assert got == {p: (sum(m.get(p, (0, 0))[0] for m in parts), toxic.get(p, (0, 0))[1], sum(p in m for m in parts)) for p in {*toxic, *(p for m in parts for p in m)}}
    model = fit_model(neighbour_counts(table, 3), 3)
    assert model.sums["total"][0] == sum(len(m) for m in parts) / 3
    assert model.pairs == {p: (c0 / 3, c1) for p, (c0, c1, _) in got.items() if c0 / 3 > PAIR_DISCOUNT or c1 > PAIR_DISCOUNT}


def brute_counts(docs):
    """{(before, word): [ordinary, toxic]} distinct words before each pair."""
    firsts = defaultdict(lambda: (set(), set()))
    for text, y in docs:
        words = words_of(text)
        for a, b, w in zip(["", "", *words], ["", *words], words):
            firsts[b, w][y].add(a)
    return {pair: tuple(map(len, found)) for pair, found in firsts.items()}


def brute_model(docs):
    """The model of all counts, from the definition."""
    pairs, words, befores = brute_counts(docs), defaultdict(lambda: [0, 0]), defaultdict(lambda: [0] * 4)
    for (b, w), c in pairs.items():
        for y in (0, 1):
            words[w][y] += c[y] > 0
            befores[b][y] += c[y]
            befores[b][2 + y] += min(c[y], PAIR_DISCOUNT)
    sums = {"total": [sum(c[y] for c in words.values()) for y in (0, 1)], "lost": [sum(min(c[y], WORD_DISCOUNT) for c in words.values()) for y in (0, 1)]}
    sums |= {"held": sum((c[0] > 0) + (c[1] > 0) for c in words.values()), "kinds": len(words)}
    return TwoClassModel(words, pairs, befores, sums)


def invented_docs(n=400, seed=4):
    rnd = random.Random(seed)
    names = "red old big new hot sea sun day cup hat".split()
    # both classes use the same words equally often; only what follows what differs
    text = lambda step: " ".join(f"{names[i]} {names[(i + step) % 10]}" for i in rnd.choices(range(10), k=12))
    return [(text(1 + 2 * (i % 2)), i % 2) for i in range(n)]


def test_probabilities_of_every_context_sum_to_one():
    model = brute_model(invented_docs(60) + [("vile vile sun", 1), ("a sea of rare words once", 0)])
    for y in (0, 1):
        for before in [*{b for b, _ in model.pairs}, "never seen"]:
            whole = sum(model.pair(before, w, y) for w in model.words) + model.pair(before, None, y, 0)
            assert abs(whole - 1) < 1e-12


def test_counts_and_model_of_spark_equal_brute_force(spark):
    docs = invented_docs(40) + [("vile vile sun", 1)] * 7 + [("", 0), (None, 1), ("Sun SUN sun", 0)] + [(f"x{c} vile y{c}", 1) for c in "abcdefghi"]
    brute = brute_model([(t or "", y) for t, y in docs])
    counts = neighbour_counts(spark.createDataFrame(docs, "text string, y int"))
    assert {(r["before"], r["word"]): (r["c0"], r["c1"]) for r in counts.collect()} == brute.pairs
    model = fit_model(counts)
    assert model.sums == brute.sums and "vile" in model.words
    assert model.words == {w: tuple(c) for w, c in brute.words.items() if max(c) > WORD_DISCOUNT}
    assert model.pairs == {p: c for p, c in brute.pairs.items() if max(c) > PAIR_DISCOUNT}
    assert set(model.befores) == {b for b, _ in model.pairs} and all(tuple(brute.befores[b]) == c for b, c in model.befores.items())
    for (b, w), c in brute.pairs.items():  # a figure that is not listed is that of all counts, or of no class alone
        for y in (0, 1):
            held = sum(n > 0 for n in brute.words[w])
            if b in model.befores:
                assert abs(model.pair(b, w, y, held) - brute.pair(b, w, y)) < 1e-12


def test_evidence_by_the_definition():
    model = brute_model(invented_docs())
    ratios = model.ratios()
    rare = math.log(model.share[1] / model.share[0])
    for text in ("red sea old cup unseen red new big red sea old", "unseen", "hat hat hat"):
        words = text.split()
        found = [math.log(model.pair(b, w, 1) / model.pair(b, w, 0)) - rare for b, w in set(zip(["", *words], words))]
        common = sum(max(-COMMON, min(COMMON, x)) for x in found)
        assert np.allclose(ratios.evidence(text), [common / len(found), (sum(found) - common) / len(found)])
    assert ratios.evidence("") == ratios.evidence("123 ...") == (0.0, 0.0)


def test_pairs_of_ordinary_words_tell_classes_apart():
    ratios = brute_model(invented_docs()).ratios()
    sums = [sum(ratios.evidence(text)) for text, _ in invented_docs(40, seed=9)]
    assert max(sums[0::2]) < 0 < min(sums[1::2])


def test_copies_teach_as_much_as_one_text():
    docs = invented_docs(40)
    one, many = brute_model([*docs, ("odd junk of one source", 1)]), brute_model([*docs, *[("odd junk of one source", 1)] * 500])
    assert one.ratios() == many.ratios()


def test_rare_words_cost_both_classes_alike():
    names = [a + b for a in "bcdfg" for b in "aeiou"]
    alone = brute_model([(f"x{n} vile y{n}", 1) for n in names] + [(f"v{n} kind w{n}", 0) for n in names]).ratios().alone
    assert alone["vile"] > 2 and alone["kind"] < -2
    # one class alone has seen these, but never more often than the discount takes
    assert abs(alone["xba"]) < 1e-12 and abs(alone["vba"]) < 1e-12
    a, b = fit_logistic([0, 0, 0, 3, 3], [0, 0, 0, 1, 1], [1, 1, 1, 1, 1])
    assert a > 0 > b


# -- quality ---------------------------------------------------------------------------------------------------


def brute_repeats(words, window=8):
    seen = Counter(tuple(words[i : i + window]) for i in range(len(words) - window + 1))
    hit = set()
    for i in range(len(words) - window + 1):
        if seen[tuple(words[i : i + window])] > 1:
            hit |= set(range(i, i + window))
    return len(hit)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.sampled_from([b"a", b"b", b"c"]), max_size=60))
def test_repeated_words_match_brute_force(words):
    assert repeated_words(words) == brute_repeats(words)


def test_base_counts():
    text = "A b\x0bc # *\nA b\n\nA b\n \n \n" + "d " * 20
    n_words, word_chars, n_symbols, n_dup, repeats, failed, *_ = judge(text)
    words = [w for w in __import__("re").split(r"[\x20\x09-\x0D]+", text) if w]
    assert (n_words, word_chars, n_symbols, n_dup) == (len(words), sum(map(len, words)), 2, 1)
    assert failed == (100 * repeats > 30 * n_words) and repeats == brute_repeats([w.encode() for w in words])


def test_compression_bands():
    rnd = random.Random(1)
    prose = " ".join("".join(rnd.choice(["th", "er", "on", "an", "re", "he", "in", "ed"]) for _ in range(rnd.randint(1, 4))) for _ in range(900))
    noise = "".join(rnd.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/") + " " * (rnd.random() < 0.02) for _ in range(6000))
    listing = "\n".join(f"item {i} costs {i % 7} coins in all" for i in range(300))
    assert judge(prose)[-1] and not judge(noise)[-1] and not judge(listing)[-1]


def test_every_byte_lies_in_a_chunk():
    rnd = random.Random(2)
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
    prose = " ".join("".join(rnd.choice(["th", "er", "on", "an", "re", "he", "in", "ed"]) for _ in range(rnd.randint(1, 4))) for _ in range(30_000)).encode()
    noise = "".join(rnd.choice(letters) for _ in range(20_000)).encode()
    phrase = b"all of the same words " * 200
    for n in [*range(0, 9000, 37), 4095, 4096, 4097, 40_000]:
        covered = sorted({i for start, stop in chunk_ranges(n) for i in range(start, stop)})
        assert covered == (list(range(n)) if n >= 400 else [])
    fits = lambda raw: compression_verdict(raw)[-1]
    assert fits(prose[:4096]) and fits(prose[:8000]) and fits(prose[:4200]) and fits(prose[:3000]) and fits(prose[:1200])
    assert not fits(prose[:4096] + noise[:4000]) and not fits(prose[:4096] + phrase[:2500])
    assert not fits(prose[:1500] + phrase[:1500])
    long = bytearray(prose[: 40 * 4096])
    long[5 * 4096 : 9 * 4096] = noise[: 4 * 4096]
    assert fits(prose[: 40 * 4096]) and not fits(bytes(long))


def test_quality_of_odd_rows(spark, odd):
    kept = keep_good(odd)
    assert kept.columns == odd.columns and kept.count() == 0
    assert keep_good(odd.limit(0)).count() == 0
    labelled = spark.read.parquet(f"{SMALL}/documents.parquet").join(spark.read.parquet(f"{SMALL}/labels.parquet"), "doc_id").where("quality = 1")
    long = [r["text"] for r in labelled.collect() if len(r["text"].split()) >= 20]
    assert all(judge(t)[-1] for t in long)


# -- media -----------------------------------------------------------------------------------------------------


def test_media_round_trip(spark, odd):
    rows = media_columns(odd).collect()
    assert len(rows) == odd.count()
    for r in rows:
        with wave.open(io.BytesIO(bytes(r["media"]))) as w:
            back = w.readframes(w.getnframes())
            assert (w.getnchannels(), w.getsampwidth()) == (1, 1)
        assert len(back) == r["payload_bytes"] and len(back) % 64 == 0 and len(back) >= max(64, r["n_bytes"])
        assert back[r["n_bytes"] :].count(0) == len(back) - r["n_bytes"]
        assert r["payload_sha256"] == hashlib.sha256(back).hexdigest() and r["tail_crc32"] == zlib.crc32(back[-64:])
        assert r["media_sha256"] == hashlib.sha256(bytes(r["media"])).hexdigest() and r["media_bytes"] == len(r["media"])
        assert list(r["fp_time"]) == sorted(r["fp_time"])
    texts = {r["doc_id"]: r["feature"] for r in rows}
    assert texts[0] == texts[1]


def test_fingerprints_find_a_tone_and_do_not_depend_on_blocks(monkeypatch):
    t = np.arange(8000)
    tone = (128 + 100 * np.sin(2 * np.pi * 30 / 256 * t)).astype(np.uint8).tobytes()
    when, code = fingerprints(tone)
    assert (code >> 16 == 30).mean() > 0.5
    noisy = np.random.default_rng(1).integers(0, 256, 60_000, np.uint8).tobytes()
    whole = fingerprints(noisy)
    monkeypatch.setattr("netquantiles.llm.media.BLOCK", 7)
    assert all((a == b).all() for a, b in zip(whole, fingerprints(noisy)))


@pytest.mark.parametrize("n", [64, 256, 320, 384, 448, 8256, 8192])
def test_last_samples_enter_a_frame(n):
    head = np.random.default_rng(2).integers(32, 127, n - 64, np.uint8).tobytes()
    t = np.arange(64)
    tails = [(128 + 100 * np.sin(2 * np.pi * f / 256 * t)).astype(np.uint8).tobytes() for f in (30, 60)]
    a, b = (spectral_peaks(head + tail) for tail in tails)
    assert [x.tolist() for x in a] != [x.tolist() for x in b]


# -- pages -----------------------------------------------------------------------------------------------------


@pytest.mark.parametrize(
    "page, want",
    [
        ("", ""),
        ("<html><body><nav><a href='/'>Home</a></nav></body></html>", ""),
        ("<body><nav><ul><li><a href='/a'>A</a></li></ul></nav><article><h1>Ti&amp;tle</h1><p>One\n two&nbsp;three &#233; <b>bold</b>text<br>next.<p>Short.</article><footer>&copy; x</footer></body>", "Ti&tle\nOne two three é boldtext next.\nShort."),
        ("<article><p>Kept as it is cut o", "Kept as it is cut o"),
        ("<article><p>Kept.</p><p>Tag is cut <a hre", "Kept.\nTag is cut"),
        ("<main><p>Long text of the page that says much about one thing.</p><div class='comments'><p>I like it very much indeed, thanks for this long text.</p></div></main>", "Long text of the page that says much about one thing."),
        ("<article><p>1 < 2 and a > b</p><script>var t='<p>no</p>';</script><!-- <p>no</p> --><p title='a>b'>Attr.</p></article>", "1 < 2 and a > b\nAttr."),
        ("<div class='cookie-notice'>We use cookies on this site for all sorts of things.</div><article><p>Body.</p><form><p>Write to us with your name and address.</p></form></article>", "Body."),
    ],
)
def test_main_text(page, want):
    assert main_text(page) == want


@pytest.mark.parametrize(
    "start",
    [
        "<html><head><title>T</title><meta charset=utf-8><body>", "<html><head><title>T</title>", "<html><head><title>T</title><style>p{}</style></head><body>",
        "<head><template><div>Two</div></template><title>T</title>", "<body><select><option>One<option>Two", "<body><button>Press", "<body><button><div>Two</div></button>",
        "<body><select><optgroup><option>Two</option></optgroup></select>", "<body><object data=x>", "<body><svg><path d=x>", "<body><audio src=x>", "<body><video><p>Two</p></video><video>",
    ],
)
@pytest.mark.parametrize("after", ["", "<button>Two</button><select><option>Two</select>"])
def test_unclosed_skipped_elements_lose_no_text(start, after):
    article = "<article><h1>Title</h1><p>The text of the page says much about one thing.</p></article>"
    got = main_text(start + article + after)
    assert got == "Title\nThe text of the page says much about one thing."


def test_pages_match_their_articles(spark):
    import html
    import re

    for r in spark.read.parquet(f"{SMALL}/pages.parquet").collect():
        body = re.sub(r"<[^>]*$", "", r["html"].split("<article>", 1)[1].split("</article>")[0])
        want = [" ".join(html.unescape(re.sub(r"<[^>]*>", "", x)).split()) for x in re.split(r"</?(?:p|h\d)>|<br>", body)]
        assert main_text(r["html"]) == "\n".join(x for x in want if x)


ROAD = "<h1>The road</h1><p>The council met on Monday and talked for three hours about the new road to the mill.</p><p>It was late.</p>"
ROAD_TEXT = "The road\nThe council met on Monday and talked for three hours about the new road to the mill.\nIt was late."


@pytest.mark.parametrize("page, want", [
    (f"<html><body class='has-sidebar single'>{ROAD}</body></html>", ROAD_TEXT),
    (f"<html class='with-menu'><article class='post comments-open'>{ROAD}</article></html>", ROAD_TEXT),
    (f"<div class='share-prices'><article>{ROAD}</article></div>", ROAD_TEXT),
    (f"<article>{ROAD}<ul><li><a href=/a>One</a></li><li><a href=/b>Two words</a></li></ul><p>End.</p></article>", ROAD_TEXT + "\nOne\nTwo words\nEnd."),
    (f"<article>{ROAD}<p>See <a href=/a>this page</a> now</p><p>The end of it all came soon.</p></article>", ROAD_TEXT + "\nSee this page now\nThe end of it all came soon."),
    (f"<div>We use cookies. By reading on you accept the terms.</div><article>{ROAD}</article>", ROAD_TEXT),
    (f"<div>This site uses cookies and needs your consent.</div><div>{ROAD}</div>", ROAD_TEXT),
    # templates that the labelled table does not have
    (f"<div id='wrap'><ul id='nav'><li><a href=/>Home</a><li><a href=/b>Blog</a></ul><div id='content'><div class='post-body'>{ROAD}<p>All workers agree to the terms.</p></div><div id='comments'><p>I was there and it was loud.</p></div></div><div id='footer'><p>Made by us</p></div></div>", ROAD_TEXT + "\nAll workers agree to the terms."),
    (f"<header class='global'><p>The Lamp</p></header><main><section>{ROAD}</section><aside class='ad-box'><p>Buy lamps here today for less.</p></aside></main><footer>(c) all of us</footer>", ROAD_TEXT),
    (f"<div class='page'><div class='cookie-bar'><p>Yes, we use them.</p></div>{ROAD}<div class='related-posts'><a href=/1>A bridge</a></div></div>", ROAD_TEXT),
    (f"<div role='main'>{ROAD}</div><div role='search'><p>Find a text in our archive</p></div>", ROAD_TEXT),
    (f"<table><tr><td><a href=/1>Home</a> <a href=/2>Map</a></td></tr><tr><td>{ROAD}</td></tr><tr><td>&copy; the council of the town, all rights reserved</td></tr></table>", ROAD_TEXT),
])
def test_main_text_of_other_templates(page, want):
    assert main_text(page) == want


def test_the_tree_does_not_hang_on_names(spark):
    """A named element decides nothing where an article lies inside it, and no name is needed for the frame."""
    assert main_text(f"<div class='sidebar'><article>{ROAD}</article></div>") == ROAD_TEXT
    assert main_text(f"<div><a href=/>Home</a> <a href=/x>All</a></div><article>{ROAD}</article><div><p>Some words of nobody in particular.</p></div>") == ROAD_TEXT
    long = "<p>" + "word " * 400 + "</p>"
    rows = [(1, f"<article>{long * 300}</article>"), (1, f"<article>{long * 300}</article>"), (2, None), (3, "")]
    got = extract_pages(spark.createDataFrame(rows, "page_id bigint, html string")).collect()
    assert sorted(len(r["text"]) for r in got) == [0, 0, 300 * 2000 - 1, 300 * 2000 - 1]
    assert extract_pages(spark.createDataFrame([], "page_id bigint, html string")).count() == 0


def test_null_pages_and_clashing_columns(spark):
    df = spark.createDataFrame([(1, None, "old"), (2, "", "old"), (None, "<p>", None)], "page_id bigint, html string, text string")
    from netquantiles.llm.html_text import extract_pages

    assert [r["text"] for r in extract_pages(df).collect()] == ["", "", ""]
    assert not isinstance(default_tree(), int)


# -- shards ----------------------------------------------------------------------------------------------------


def test_shards_are_even_gapless_and_keep_small_groups(spark):
    rnd = random.Random(2)
    rows = [(i, "copy " * 20 if i % 3 == 0 else f"text {i} " * rnd.randint(1, 30)) for i in range(6000)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = shard_documents(df).collect()
    assert sorted(r["doc_id"] for r in got) == list(range(6000))
    slots, sizes = defaultdict(list), Counter()
    for r in got:
        slots[r["shard"]].append(r["slot"])
        sizes[r["shard"]] += r["size"]
        text = rows[r["doc_id"]][1].encode()
        assert r["size"] == len(text) + 1 and r["text_crc32"] == zlib.crc32(text)
    assert all(sorted(v) == list(range(len(v))) for v in slots.values()) and len(slots) == 16
    assert max(sizes.values()) <= 1.02 * min(sizes.values())
    again = {r["doc_id"]: (r["shard"], r["slot"]) for r in shard_documents(df.repartition(7)).collect()}
    assert again == {r["doc_id"]: (r["shard"], r["slot"]) for r in got}


@pytest.mark.parametrize("slack", [0.05, 0.0005])
def test_overflow_goes_clockwise_and_growth_moves_little(slack):
    loads = [((a, 0), 10) for a in range(16000)]
    before, after = place_arcs(loads, 16, 64, slack), place_arcs(loads, 17, 64, slack)
    held = Counter(before.values())
    assert max(held.values()) * 10 <= (1 + slack) * 160_000 / 16 + 10
    moved = sum(before[k] != after[k] for k in before)
    assert moved < 0.35 * len(before)


def test_only_a_group_larger_than_a_share_is_cut(spark):
    groups = [("hot " * 30, 2500), ("warm " * 20, 300), ("two", 2), ("three " * 3, 3)] + [(f"pair {i} " * 5, 2) for i in range(300)] + [(f"single {i} " * 6, 1) for i in range(2500)]
    rows = list(enumerate(text for text, n in groups for _ in range(n)))
    got = shard_documents(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    shards, sizes = defaultdict(set), Counter()
    for r in got:
        shards[rows[r["doc_id"]][1]].add(r["shard"])
        sizes[r["shard"]] += r["size"]
    assert len(got) == len(rows) and [t[:3] for t, s in shards.items() if len(s) > 1] == ["hot"]
    assert max(sizes.values()) <= 1.02 * min(sizes.values())


def test_shards_of_odd_rows(spark, odd):
    got = shard_documents(odd).collect()
    assert len(got) == odd.count() and {r["size"] for r in got if r["doc_id"] in (0, 1)} == {1}
    assert shard_documents(odd.limit(0)).count() == 0


# -- mixing ----------------------------------------------------------------------------------------------------


def brute_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: WEIGHTS[i % 3] for i, s in enumerate(names)}
    left, target, open_ = 1.5 * sum(sizes.values()), {}, set(names)
    while open_:
        level = left / sum(weight[s] for s in open_)
        over = {s for s in open_ if level * weight[s] > 2 * sizes[s]}
        if not over:
            target |= {s: level * weight[s] for s in open_}
            break
        for s in over:
            target[s] = 2.0 * sizes[s]
            left -= target[s]
        open_ -= over
    return target


@pytest.mark.parametrize("sizes", [{"a": 100, "b": 10, "c": 1}, {"a": 5, None: 7, "B": 900, "é": 40, "zz": 3}, {"only": 9}, {"a": 0, "b": 6}, {"a": 0}])
def test_targets_match_brute_force(spark, sizes):
    df = spark.createDataFrame(list(sizes.items()), "source string, source_size bigint")
    got = {r["source"]: r["target"] for r in source_rates(df).collect()}
    want = brute_targets(sizes)
    assert set(got) == set(want) and all(math.isclose(got[s], want[s], abs_tol=1e-6) for s in want)


def test_mix_takes_near_targets_and_repeats(spark):
    rnd = random.Random(4)
    rows = [(i, "w " * rnd.randint(1, 20), None if i % 10 == 0 else f"s{i % 7}") for i in range(8000)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string")
    plan = mix_plan(df).select("doc_id", "source", "mix.*").collect()
    taken, target = Counter(), {}
    for r in plan:
        taken[r["source"]] += r["size"] * r["copies"]
        target[r["source"]] = r["target"]
        assert 0 <= r["copies"] <= 2 and r["copies"] in (int(r["rate"]), int(r["rate"]) + 1)
    assert all(abs(taken[s] - target[s]) < 0.06 * target[s] for s in target)
    copies = {r["doc_id"]: r["copies"] for r in plan}
    got = Counter(r["doc_id"] for r in mix_documents(df.repartition(5)).collect())
    assert got == Counter({i: c for i, c in copies.items() if c})


def test_mix_of_odd_rows(spark, odd):
    got = mix_plan(odd.withColumn("mix", F.lit(1))).collect()
    assert len(got) == odd.count() and mix_plan(odd.limit(0)).count() == 0
    assert mix_documents(odd).columns == odd.columns


# -- contracts -------------------------------------------------------------------------------------------------

COLUMNS = {
    "op1_prefix_token_counts": {"doc_id": "bigint", "n_bytes": "bigint", "n_tokens": "bigint", "over_limit": "boolean"},
    "op2_line_dedup": {"doc_id": "bigint", "n_lines": "bigint", "n_dropped": "bigint", "kept_sha256": "string"},
    "op3_minhash_near_dup": {"doc_id": "bigint", "n_shingles": "bigint", "component_id": "bigint", "kept": "boolean"},
    "op4_toxicity": {"doc_id": "bigint", "held_out": "boolean", "score": "double", "predicted": "int"},
    "op5_quality_rules": {"doc_id": "bigint", "n_words": "bigint", "word_chars": "bigint", "n_symbols": "bigint", "n_dup_lines": "bigint", "n_repeat_words": "bigint", "base_failed": "boolean", "kept": "boolean"},
    "op6_wav_fingerprints": {"doc_id": "bigint", "n_bytes": "bigint", "payload_bytes": "bigint", "payload_sha256": "string", "tail_crc32": "bigint", "media_bytes": "bigint", "media_sha256": "string", "feature": "string"},
    "op7_main_text": {"page_id": "bigint", "url": "string", "text": "string", "n_chars": "bigint"},
    "op8_ring_shards": {"doc_id": "bigint", "size": "bigint", "text_crc32": "bigint", "law": "string", "shard": "int", "slot": "bigint", "grown_shard": "int"},
    "op9_bpe_round_trip": {"doc_id": "bigint", "n_tokens": "bigint", "ids_sha256": "string", "decoded_sha256": "string"},
    "op10_source_mix": {"doc_id": "bigint", "size": "bigint", "source_size": "bigint", "target": "double", "taken": "bigint"},
}


@pytest.mark.parametrize("name", COLUMNS)
def test_contract_columns(spark, name):
    found = dict(Q.queries()[name](spark, SMALL).dtypes)
    assert {c: found.get(c) for c in COLUMNS[name]} == COLUMNS[name]


@pytest.mark.parametrize("name", ["op2_line_dedup", "op10_source_mix"])
def test_sql_agrees(spark, duck, name):
    frame = Q.queries()[name](spark, SMALL)
    columns = sorted(frame.columns)
    result = duck.execute(Q.oracle_sql()[name])
    names = [d[0] for d in result.description]
    want = sorted(json.dumps([r[names.index(c)] for c in columns], default=str) for r in result.fetchall())
    assert sorted(json.dumps([r[c] for c in columns], default=str) for r in frame.collect()) == want
