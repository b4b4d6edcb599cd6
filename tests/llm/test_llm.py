"""The training-data operators: brute force, round trips, held-out accuracy, and odd inputs."""

import base64
import hashlib
import os
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from evalpipe.llm import decontaminate, exact_dedup, language_id, licenses, near_dup, packing, quality, substring_dedup, token_store, warc
from evalpipe.llm.components import components
from evalpipe.llm.frames import RELEASE, Scratch, text_buffer
from evalpipe.llm.words import SPACE_SEP, hashes, spans, windows

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SCHEMA = "doc_id long, text string, lang string, score string, kept string, n_words string"
ODD = [
    (1, None, "en", "x", "y", "z"), (2, "", "en", "x", "y", "z"), (3, " \n\t ", None, None, None, None), (4, "one two", "en", "x", "y", "z"), (5, "one two", "en", "x", "y", "z"), (5, "one two", "en", "x", "y", "z"),
    (6, "é" * 50 + " wörd " * 30, "fr", "x", "y", "z"), (None, "no id here at all " * 5, "en", "x", "y", "z"), (7, "long " * 60_000, "en", "x", "y", "z"), (8, "a\x00b\x1cc   d", "en", "x", "y", "z"),
]
TOK = pytest.importorskip("evalpipe._tokenizer_assets").path("word_bpe_49k.json")


@pytest.fixture
def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA)


@pytest.fixture
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def words(t):
    return WORD.findall((t or "").translate(LOWER))


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(st.sampled_from("aAbB é.\n\tz0"), max_size=30), max_size=6))
def test_word_spans(texts):
    buf, off = text_buffer(pa.array(texts, pa.string()))
    s, e, first = spans(buf, off, SPACE_SEP)
    got = [[buf[a:b].tobytes().decode() for a, b in zip(s[x:y], e[x:y], strict=True)] for x, y in zip(first[:-1], first[1:], strict=True)]
    assert got == [re.findall(r"[^\x20\x09-\x0D]+", t) for t in texts]
    h = hashes(buf, s, e, False)
    flat = [w for g in got for w in g]
    assert len({(w, int(x)) for w, x in zip(flat, h, strict=True)}) == len(set(flat)) == len(set(h.tolist()))


# 1 decontamination


def brute_hits(text, items, n=10):
    w, hit, found = words(text), set(), set()
    for i, t in items:
        x = words(t)
        k = min(n, len(x))
        grams = {tuple(x[j : j + k]) for j in range(len(x) - k + 1)} if k else set()
        for j in range(len(w) - k + 1 if k else 0):
            if tuple(w[j : j + k]) in grams:
                hit |= set(range(j, j + k))
                found.add(i)
    return len(w), len(hit), sorted(found)


def test_contamination_against_brute_force(spark, docs):
    bench = spark.read.parquet(f"{SF}/benchmark.parquet").union(spark.createDataFrame([(900, "the of"), (901, None), (902, "!!")], "item_id long, text string"))
    items = [tuple(r) for r in bench.collect()]
    for most in (16 << 20, 3000):  # one part, and many
        got = {r["doc_id"]: (r["n_words"], r["n_hit"], list(r["hit_items"])) for r in decontaminate.contamination(docs.select("doc_id", "text"), bench, most_bytes=most).collect()}
        assert got == {r["doc_id"]: brute_hits(r["text"], items) for r in docs.collect()}


def test_contamination_odd(spark, odd, none):
    bench = spark.createDataFrame([(1, "One TWO"), (2, "long " * 12)], "item_id long, text string")
    assert decontaminate.contamination(odd, bench).where("contaminated").count() == 4
    clean = decontaminate.decontaminate(odd, bench)
    assert clean.columns == odd.columns and clean.count() == len(ODD) - 4
    cut = decontaminate.decontaminate(spark.createDataFrame([(1, "Ä x, One  two. y")], "doc_id long, text string"), bench, remove="spans")
    assert cut.first()["text"] == "Ä x, . y"
    assert decontaminate.contamination(none, bench).count() == 0
    assert decontaminate.contamination(odd, bench.limit(0)).where("contaminated").count() == 0


# 2 licences


def test_expressions():
    assert licenses.parse("MIT OR Apache-2.0 AND BSD") == ["MIT", "Apache-2.0", "BSD", "and", "or"]
    assert licenses.parse("(MIT OR X) AND Y WITH e") == ["MIT", "X", "or", "Y", "e", "with", "and"]
    assert all(licenses.parse(x) is None for x in ("", "MIT OR", "(MIT", "MIT)", "MIT MIT", "AND", "()"))
    assert licenses.allowed("MIT OR GPL-3.0", {"mit"}) and not licenses.allowed("MIT AND GPL-3.0", {"mit"}) and licenses.allowed("GPL-2.0 WITH Classpath", {"gpl-2"})


def test_licenses_against_brute_force(spark, docs):
    got = {r["doc_id"]: r for r in licenses.license_scan(docs.select("doc_id", "text")).collect()}
    for r in docs.collect():
        w = words(r["text"])
        places = sorted((j, label) for p, label in licenses.BASE.items() for x in [p.split()] for j in range(len(w)) if w[j : j + len(x)] == x)
        g = got[r["doc_id"]]
        assert (g["n_words"], g["n_base"], g["first_word"], g["last_word"]) == (len(w), len(places), places[0][0] if places else None, places[-1][0] if places else None)
        assert g["base_labels"] == ",".join(sorted({b for _, b in places})) and set(g["base_labels"].split(",")) - {""} <= set(g["labels"].split(","))
        assert 0 <= g["score"] <= 1


def test_licenses_odd(spark, odd, none):
    x = licenses.scan_text("// SPDX-License-Identifier: (MIT OR Apache-2.0)\nunder the MIT license under the mit license")
    assert x["labels"] == "apache-2,mit" and x["n_base"] == 2 and x["license_tags"] == ["(MIT OR Apache-2.0)"]
    assert licenses.license_scan(odd).count() == len(ODD) and licenses.license_scan(none).count() == 0


def test_tags_end_where_their_expression_does(spark):
    of = lambda x: licenses.scan_text(f"SPDX-License-Identifier: {x}")
    for x, want, labels in [("MIT -->", "MIT", "mit"), ("MIT. See LICENSE", "MIT", "mit"), ("(MIT OR GPL-2.0).", "(MIT OR GPL-2.0)", "gpl-2,mit"), ("MIT (see LICENSE", "MIT", "mit"), ("GPL-3.0-->", "GPL-3.0", "gpl-3"), ("MIT AND", "MIT AND", ""), ("MIT AND (GPL-2.0", "MIT AND (GPL-2.0", ""), ("", "", "")]:
        got = of(x)
        assert (got["license_tags"], got["labels"]) == ([want], labels)
    rows = ["GNU General Public License", "Mozilla Public License", "SPDX-License-Identifier: MIT OR GPL-3.0", "GNU General Public License\nSPDX-License-Identifier: MIT OR GPL-3.0", "under the MIT license", "none"]
    x = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    assert sorted(r["doc_id"] for r in licenses.permitted_only(x, {"mit"}).collect()) == [2, 4, 5]


# 3 and 6 classifiers


def held(i):
    return zlib.crc32(str(i).encode()) % 5 == 0


def test_language_accuracy(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    m = language_id.fit_from(d)
    rows = [r for r in language_id.identify(d, m).collect() if held(r["doc_id"])]
    assert np.mean([r["lang"] == r["lang_pred"] for r in rows]) > 0.97 and all(0 <= r["score"] <= 1 for r in rows)


def test_language_odd(spark, odd, none, docs):
    m = language_id.fit_from(docs.select("doc_id", "text", "lang"))
    got = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(odd, m).collect()}
    assert got[1] == got[2] == got[3] == "und" and got[6] in m.langs
    assert language_id.identify(none, m).count() == 0
    assert language_id.fit([]).langs == ["und"]


def test_quality_accuracy(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet").select("doc_id", "quality")
    m = quality.fit_from(d, labels)
    rows = [r for r in quality.score(d, m).join(labels, "doc_id").collect() if held(r["doc_id"])]
    assert np.mean([r["predicted"] == r["quality"] for r in rows]) > 0.9


def test_quality_gradient():
    rng = np.random.default_rng(0)
    p = {"filters": rng.normal(0, 0.3, (quality.WIDTH, 256, quality.FILTERS)), "shift": np.full(quality.FILTERS, 0.1), "top": rng.normal(0, 0.3, quality.FILTERS), "mean": rng.normal(0, 0.3, quality.FILTERS), "bias": np.zeros(1)}
    buf = rng.integers(97, 101, 900).astype(np.uint8)
    off, y = np.array([0, 3, 500, 900]), np.array([1, 0, 1])

    def loss(q):
        m = quality.QualityModel(q["filters"], q["shift"], q["top"], q["mean"], float(q["bias"][0]))
        s = m.scores(buf, off)
        return -np.mean(y * np.log(s) + (1 - y) * np.log(1 - s))

    g = quality._gradient(p, buf, off, y)
    for k, at in (("top", 2), ("mean", 3), ("bias", 0), ("shift", 1)):
        q = {a: b.copy() for a, b in p.items()}
        q[k].flat[at] += 1e-3
        r = {a: b.copy() for a, b in p.items()}
        r[k].flat[at] -= 1e-3
        assert g[k].flat[at] == pytest.approx((loss(q) - loss(r)) / 2e-3, abs=2e-3)


def test_quality_filters_see_every_place():
    """A word counts alike at odd and even offsets and at the very end of a text of any length."""
    word = b"signal"
    f = np.zeros((quality.WIDTH, 256, quality.FILTERS))
    for j, c in enumerate(word):
        f[j, c, 0] = 1.0
    m = quality.QualityModel(f, np.full(quality.FILTERS, -5.0), np.eye(quality.FILTERS)[0] * 4, np.zeros(quality.FILTERS), 0.0)
    texts = [b"." * k + word for k in range(6)] + [b"." * k + word + b"..." for k in range(6)]
    buf, off = np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    got = m.scores(buf, off)
    assert np.allclose(got, 1 / (1 + np.exp(-4.0)))


def test_quality_odd(spark, odd, none):
    m = quality.fit([])
    assert [r["predicted"] for r in quality.score(odd, m).collect()] and quality.score(none, m).count() == 0
    assert quality.drop_rejected(odd, m).columns == odd.columns


# 4 near duplicates


def brute_classes(rows):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(LOWER))
        sets[i] = frozenset(tuple(w[j : j + 5]) for j in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(i for i in sets if sets[i])
    for n, a in enumerate(ids):
        for b in ids[:n]:
            k = len(sets[a] & sets[b])
            if 100 * k >= 80 * (len(sets[a]) + len(sets[b]) - k):
                x, y = top(a), top(b)
                up[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), top(i)) for i in sets}


def near_rows(seed, groups=6, size=40):
    """Near copies at all distances, chains, frequent passages and short texts."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefg") for _ in range(rng.randrange(2, 7)))
    hot, rows = [word() for _ in range(30)], []
    for _ in range(groups):
        base = [word() for _ in range(rng.randrange(4, 120))]
        for _ in range(size):
            w = list(base)
            for _ in range(rng.randrange(0, max(2, len(w) // 12))):
                w[rng.randrange(len(w))] = word()
            if rng.random() < 0.3:
                base = w
            rows.append(" ".join(w + (hot if rng.random() < 0.3 else [])))
    return [(i * 3, t) for i, t in enumerate(rng.sample(rows, len(rows)))]


@pytest.mark.parametrize("seed", [1, 2])
def test_classes_against_brute_force(spark, seed):
    rows = near_rows(seed)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_dup.classes(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), Scratch(spark)).collect()}
    assert got == brute_classes(rows)


def linked(spark, rows):
    x = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    return sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in near_dup.classes(x, Scratch(spark)).collect())


def test_classes_of_words_that_fooled_a_polynomial(spark):
    a, b = thue_morse()
    rows = [(1, " ".join(f"{a}{i}" for i in range(9))), (2, " ".join(f"{b}{i}" for i in range(9))), (3, a), (4, b), (5, a)]
    assert linked(spark, rows) == [(1, 5, 1), (2, 5, 2), (3, 1, 3), (4, 1, 4), (5, 1, 3)]


def test_classes_with_repeated_ids(spark):
    a, b, c = (" ".join(f"{x}{i}" for i in range(40)) for x in "abc")
    rows = [(9, a), (5, f"{a} z"), (5, b), (5, None), (7, f"{b} y"), (7, f"{b} y"), (8, c), (None, c), (3, "")]
    assert linked(spark, [r for r in rows if r[0]]) == [(3, 0, 3), (5, 0, 5), (5, 36, 5), (5, 37, 5), (7, 37, 5), (7, 37, 5), (8, 36, 8), (9, 36, 5)]
    assert (None, 36, None) in [(r["doc_id"], r["n_shingles"], r["component_id"]) for r in near_dup.classes(spark.createDataFrame(rows, "doc_id long, text string"), Scratch(spark)).collect()]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.lists(st.sampled_from("aAbc"), max_size=12), st.lists(st.sampled_from("aAbc"), max_size=12)), min_size=1, max_size=8))
def test_overlaps_against_brute_force(pairs):
    def shingles(w):
        w = [x.lower() for x in w]
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} - {()}

    got = near_dup.overlaps(pa.array([" ".join(a) for a, _ in pairs]), pa.array([" ".join(b) for _, b in pairs]))
    assert [tuple(x) for x in zip(*(g.tolist() for g in got), strict=True)] == [(len(shingles(a) & shingles(b)), len(shingles(a) | shingles(b))) for a, b in pairs]


def test_classes_odd(spark, odd, none):
    got = [(r["doc_id"], r["n_shingles"], r["component_id"]) for r in near_dup.classes(odd, Scratch(spark)).collect()]
    assert len(got) == len(ODD) and (None, 17, None) not in [x for x in got if x[0] is not None]
    by = {x[0]: x for x in got}
    assert by[1] == (1, 0, 1) and by[3] == (3, 0, 3) and by[5][2] == 4 and by[7][1] == 1
    assert near_dup.classes(none, Scratch(spark)).count() == 0
    assert near_dup.one_of_each(odd, Scratch(spark)).columns == odd.columns


def test_blocks_skip_nothing():
    rng = np.random.default_rng(4)
    m = 1500
    n = np.sort(rng.integers(20, 60, m))
    g = {"n": n, "pos": rng.integers(0, 5, m), "sketch": rng.integers(0, 3, (m, near_dup.SKETCH_WORDS)).astype(np.uint64), "comp": rng.integers(0, 200, m)}
    got = {(int(a), int(b)) for i, j in near_dup._candidates(g, 80, True) for a, b in zip(i, j, strict=True)}
    rest = n - g["pos"] - 1
    want = set()
    for i in range(m):
        j = np.arange(i)
        need = near_dup.least_overlap(n[i] + n[j], 80)
        ok = (100 * n[j] >= 80 * n[i]) & (1 + np.minimum(rest[i], rest[j]) >= need) & (g["comp"][j] != g["comp"][i])
        ok &= np.bitwise_count(g["sketch"][i] ^ g["sketch"][j]).sum(1) <= n[i] + n[j] - 2 * need
        want |= {(i, int(x)) for x in j[ok]}
    assert got == want


def test_components(spark):
    rng = random.Random(3)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(150)] + [(1000 + i, 1001 + i) for i in range(60)]
    up = {}

    def top(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in links:
        x, y = top(a), top(b)
        up[max(x, y)] = min(x, y)
    got = {r["node"]: r["label"] for r in components(spark.createDataFrame(links, "a long, b long"), Scratch(spark)).collect()}
    assert got == {x: top(x) for a, b in links if a != b for x in (a, b)}


# 5 and 7 tokens


def test_perfect_index():
    for n in (0, 1, 2, 17, 3000):
        keys = np.random.default_rng(n).choice(10**9, n, replace=False)
        lens = np.arange(n) % 7
        x = token_store.PerfectIndex.from_bytes(token_store.PerfectIndex.build(keys, np.zeros(n, np.int64), np.cumsum(lens) - lens, lens).to_bytes())
        found, offs, got = x.find(keys, np.zeros(n, np.int64))
        assert found.all() and (got == lens).all() and (offs == np.cumsum(lens) - lens).all()
        if n > 10:
            assert not x.find(keys + 10**10, np.zeros(n, np.int64))[0].any()


def encodings(rows):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(TOK)
    return [x.ids for x in t.encode_batch([r or "" for r in rows], add_special_tokens=False)]


def test_token_store_edges(spark):
    rows = [(None, "a"), (-(2**63), "b c"), (0, "d"), (None, "e f g"), (0, "h"), (2**63 - 1, "i")]
    path = Scratch(spark).path("t")
    token_store.write_tokens(spark.createDataFrame(rows, "doc_id long, text string"), path, TOK)
    got = sorted((r["doc_id"] is not None, r["doc_id"] or 0, r["n_tokens"]) for r in token_store.digests(spark, path).collect())
    assert got == sorted((i is not None, i or 0, len(e) + 1) for (i, _), e in zip(rows, encodings([t for _, t in rows]), strict=True))
    assert token_store.look_up(spark, path, []).count() == 0
    assert {r["doc_id"] for r in token_store.look_up(spark, path, [-(2**63), 0, 5]).collect()} == {-(2**63), 0}


def test_token_store_round_trip(spark, docs, odd, none):
    for x in (docs, odd):
        path = Scratch(spark).path("t")
        token_store.write_tokens(x, path, TOK)
        rows = sorted(((r["doc_id"], r["text"]) for r in x.collect()), key=lambda r: (r[0] is not None, r[0] or 0))
        got = sorted(((r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in token_store.digests(spark, path).collect()), key=lambda r: r[1])
        at, want = 0, []
        for (i, _), ids in zip(rows, encodings([t for _, t in rows]), strict=True):
            want.append((i, at, len(ids) + 1, zlib.crc32(np.array([*ids, 2], "<u4").tobytes())))
            at += len(ids) + 1
        assert got == want
        if x is docs:
            hit = {r["doc_id"]: r["ids"] for r in token_store.look_up(spark, path, [3, 77, 10**9]).collect()}
            assert set(hit) == {3, 77} and hit[3] == [*encodings([dict(rows)[3]])[0], 2]
    path = Scratch(spark).path("t")
    token_store.write_tokens(none, path, TOK)
    assert token_store.read_tokens(spark, path).count() == 0


def test_plan_is_exact():
    rng = random.Random(1)
    for _ in range(20):
        room = rng.choice([10, 64, 2048])
        counts = {rng.randrange(1, room + 1): rng.randrange(1, 50) for _ in range(rng.randrange(1, 60))}
        p = packing.plan(dict(counts), room)
        used: dict[int, int] = {}
        for items, times in p:
            assert sum(items) <= room and times > 0
            for x in items:
                used[x] = used.get(x, 0) + times
        assert used == counts and len(p) <= 4 * len(counts) + 8
    assert packing.plan({5: 2, 3: 1, 2: 1}, 10) == [((5, 5), 1), ((3, 2), 1)]


def test_sum_index_finds_what_there_is():
    """Every exact combination that exists is found, also after lengths have run out."""
    from itertools import combinations_with_replacement

    rng = random.Random(6)
    for _ in range(60):
        counts = {rng.randrange(1, 30): rng.randrange(1, 3) for _ in range(rng.randrange(1, 12))}
        index = packing.SumIndex(counts, 40)
        while any(index.left):
            for total in range(1, 41):
                some = [x for x, n in enumerate(index.left) if n]
                for size, got in ((2, index.two(total)), (3, index.three(total))):
                    there = any(sum(c) == total and all(index.left[x] >= c.count(x) for x in c) for c in combinations_with_replacement(some, size))
                    assert (got is not None) == there and (got is None or sum(got) == total and all(index.left[x] >= got.count(x) for x in got))
            index.take([rng.choice([x for x, n in enumerate(index.left) if n])])


def test_packing(spark, docs, odd, none):
    for x in (docs, odd):
        o = packing.pack(packing.pieces(x, TOK, with_ids=True), Scratch(spark))
        rows = sorted(o.collect(), key=lambda r: (r["sequence_id"], r["offset"]))
        at = {}
        for r in rows:
            assert r["offset"] == at.get(r["sequence_id"], 0)
            at[r["sequence_id"]] = r["offset"] + r["length"]
        assert max(at.values()) <= packing.ROOM and sum(at.values()) == sum(len(i) + 1 for i in encodings([r["text"] for r in x.collect()]))
        assert len(at) <= 1.02 * sum(at.values()) / packing.ROOM + 2
        seqs = packing.sequences(o)
        assert {r["sequence_id"]: len(r["ids"]) // 4 for r in seqs.collect()} == at
    assert packing.pack(packing.pieces(none, TOK), Scratch(spark)).count() == 0


# 8 substring removal


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 5), min_size=13, max_size=30), st.lists(st.integers(0, 5), max_size=20), st.lists(st.integers(0, 5), max_size=20))
def test_symbols_depend_on_the_window_alone(mid, before, after):
    def symbols(seq):
        h = windows(np.array(seq, np.uint64), 1)
        at, s = substring_dedup.cores(h, np.array([0, len(seq)]))
        return {tuple(seq[a : a + 13]): int(x) for a, x in zip(at, s, strict=True)}

    a, b = symbols(mid), symbols(before + mid + after)
    assert all(b[w] == x for w, x in a.items())


def brute_removal(rows, span=13):
    first, out = {}, {}
    split = {i: re.findall(r"[^\x20\x09-\x0D]+", t or "") for i, t in rows}
    for i, w in split.items():
        for j in range(len(w) - span + 1):
            g = tuple(w[j : j + span])
            first[g] = min(first.get(g, i), i)
    for i, w in split.items():
        gone = {j + d for j in range(len(w) - span + 1) if first[tuple(w[j : j + span])] < i for d in range(span)}
        out[i] = (len(w), len(gone), hashlib.sha256(" ".join(x for j, x in enumerate(w) if j not in gone).encode()).hexdigest())
    return out


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_removal_against_brute_force(spark, seed):
    rng = random.Random(seed)
    line = lambda n: [rng.choice(["the", "of", "a", *(f"w{rng.randrange(400)}" for _ in range(4))]) for _ in range(n)]
    shared, rows = [line(rng.randrange(10, 60)) for _ in range(8)], []
    for i in range(150):
        w = line(rng.randrange(0, 40))
        for _ in range(rng.randrange(0, 4)):
            s = rng.choice(shared)
            w += s[rng.randrange(0, 5) :] + line(rng.randrange(0, 20))
        if rng.random() < 0.1:
            w += ["x"] * rng.randrange(10, 60)
        rows.append((i, " ".join(w) if rng.random() < 0.9 or not rows else rng.choice(rows)[1]))
    rng.shuffle(rows)
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), Scratch(spark)).collect()}
    assert got == brute_removal(rows)


def brute_rows(rows, span=13):
    """Rows, ids may repeat: each loses what also starts in a row with a smaller id."""
    split = [(i, (t or "").encode().split()) for i, t in rows]
    first = {}
    for i, w in split:
        for j in range(len(w) - span + 1):
            g = tuple(w[j : j + span])
            first[g] = min(first.get(g, i), i)
    out = []
    for i, w in split:
        gone = {j + d for j in range(len(w) - span + 1) if first[tuple(w[j : j + span])] < i for d in range(span)}
        out.append((i, len(w), len(gone), hashlib.sha256(b" ".join(x for j, x in enumerate(w) if j not in gone)).hexdigest()))
    return sorted(out)


def thue_morse(n=10):
    a = "a"
    for _ in range(n):
        a += a.translate(str.maketrans("ab", "ba"))
    return a, a.translate(str.maketrans("ab", "ba"))


def removed(spark, rows):
    x = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    return sorted((r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring_dedup.remove_repeats(x, Scratch(spark)).collect())


def test_removal_of_words_that_fooled_a_polynomial(spark):
    a, b = thue_morse()
    rows = [(1, " ".join([a] * 13)), (2, " ".join([b] * 13)), (3, " ".join([a] * 13))]
    assert removed(spark, rows) == brute_rows(rows) and [r[2] for r in removed(spark, rows)] == [0, 0, 13]


def test_removal_with_repeated_ids(spark):
    a, b, c = (" ".join(f"{x}{i}" for i in range(20)) for x in "abc")
    rows = [(1, a), (5, a), (5, b), (5, b), (5, f"{b} {c}"), (7, f"{c} {b} x"), (9, f"y {b}")]
    assert removed(spark, rows) == brute_rows(rows)


def test_removal_survives_colliding_symbols(spark, monkeypatch):
    """With all word hashes equal every window stands under one symbol: the words alone decide."""
    rng = random.Random(9)
    docs = [[f"w{rng.randrange(60)}" for _ in range(40)] for _ in range(6)]
    rows = [(i, " ".join(docs[rng.randrange(6)][rng.randrange(8) : rng.randrange(25, 40)] + [f"u{i}"])) for i in range(30)]
    part = pa.table({"symbol": [7] * 30, "doc_id": [r[0] for r in rows], "name": [0] * 30, "starts": [[0]] * 30, "size": [len(r[1].split()) - 12 for r in rows], "context": [r[1].encode() for r in rows]})
    part = part.cast(pa.schema([("symbol", pa.int64()), ("doc_id", pa.int64()), ("name", pa.int64()), ("starts", pa.list_(pa.int32())), ("size", pa.int32()), ("context", pa.binary())]))
    cover = lambda bs: {(d, x) for b in bs for d, lo, hi in zip(b["doc_id"].to_pylist(), b["lo"].to_pylist(), b["hi"].to_pylist(), strict=True) for x in range(lo, hi)}
    first, want = {}, set()
    for i, t in rows:
        w = t.split()
        for j in range(len(w) - 12):
            if first.setdefault(tuple(w[j : j + 13]), i) < i:
                want.add((i, j))
    monkeypatch.setattr(substring_dedup, "hashes", lambda buf, s, e, low: np.zeros(len(s), np.uint64))
    assert want and cover([substring_dedup._compare(part, 13)]) == want
    assert cover(substring_dedup._stream_group(iter(part.to_batches()), 13, 5)) == want


def test_large_groups_are_streamed(spark):
    rng = random.Random(11)
    hot = [f"h{i}" for i in range(30)]
    rows = [(i, " ".join([f"p{rng.randrange(9)}" for _ in range(rng.randrange(3, 14))] + hot + [f"q{rng.randrange(9)}" for _ in range(rng.randrange(3, 14))])) for i in range(120)]
    x = spark.createDataFrame(rows, "doc_id long, text string").repartition(7)
    shared = substring_dedup._settle(substring_dedup.signatures(x)).groupBy("doc_id").agg(F.collect_set("name").alias("symbols"))
    told = Scratch(spark).keep(substring_dedup.contexts(substring_dedup._packed(x), shared), "told")
    cover = lambda d: {(r["doc_id"], i) for r in d.collect() for i in range(r["lo"], r["hi"])}
    assert cover(substring_dedup.repeated(told)) == cover(substring_dedup.repeated(told, group_bytes=300, room=4)) != set()


def test_removal_odd(spark, odd, none):
    got = substring_dedup.remove_repeats(odd, Scratch(spark)).collect()
    assert len(got) == len(ODD) and all(r["n_removed"] == 0 for r in got)
    assert substring_dedup.remove_repeats(none, Scratch(spark)).count() == 0


# 9 exact deduplication


def test_grace_fold_recurses():
    rng = random.Random(2)
    texts = [f"text {rng.randrange(300)} " * rng.randrange(1, 9) for _ in range(2000)]
    rec = [(hashlib.sha256(t.encode()).digest(), t, i, 1) for i, t in enumerate(texts)]
    want = {}
    for i, t in enumerate(texts):
        want[t] = (i, want.get(t, (0, 0))[1] + 1)
    got = [(t, top, n) for _, t, top, n in exact_dedup.grace_fold(iter(rec), budget=900)]
    assert sorted(got) == sorted((t, *v) for t, v in want.items())


def test_exact_odd(spark, odd, none):
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.exact_classes(odd).collect()}
    assert got[1] == (2, 2, False) and got[2] == (2, 2, True) and got[4] == (5, 3, False) and got[5] == (5, 3, True) and got[None][2]
    assert exact_dedup.exact_classes(none).count() == 0
    kept = exact_dedup.drop_exact_copies(odd)
    assert kept.columns == odd.columns and kept.count() == 7


def test_exact_with_clashing_names_and_ties(spark):
    rows = [(5, "t", "u", 1), (5, "t", "u", 2), (3, "t", "w", 3), (None, None, "x", 4)]
    x = spark.createDataFrame(rows, "doc_id long, text string, __sha string, keep_id int")
    kept = exact_dedup.drop_exact_copies(x)
    assert kept.columns == x.columns
    got = sorted((r[0] or 0, r[1] or "", r[2]) for r in kept.collect())
    assert got == [(0, "", "x"), (5, "t", "u")] and {tuple(r) for r in kept.collect()} == {tuple(r) for r in exact_dedup.drop_exact_copies(x.repartition(3)).collect()}


def test_exact_keeps_columns_of_every_type(spark):
    x = spark.sql("""SELECT id AS doc_id, if(id % 50 = 0, NULL, concat('t', id % 40)) AS text, timestamp_micros(id * 86399000001) AS a, date_add(DATE'2020-01-01', CAST(id AS INT)) AS b,
        CAST(id / 7 AS DECIMAL(20, 5)) AS c, array(id, NULL) AS d, map('k', id) AS e, named_struct('x', id, 'y', CAST(NULL AS STRING)) AS f, CAST('z' AS BINARY) AS g, id % 2 = 0 AS h,
        CAST(timestamp_micros(id) AS TIMESTAMP_NTZ) AS i, CAST(id AS TINYINT) AS j, CAST(NULL AS INT) AS k, make_dt_interval(CAST(id AS INT)) AS l, sqrt(id) AS m FROM range(120)""")
    kept = exact_dedup.drop_exact_copies(x.repartition(7), budget=500)
    plan = kept._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "Join" not in plan
    last = {}
    for r in x.collect():
        last[r["text"] or ""] = r
    assert kept.dtypes == x.dtypes and sorted(kept.collect(), key=lambda r: r["doc_id"]) == sorted(last.values(), key=lambda r: r["doc_id"])


def test_exact_group_of_a_third(spark):
    rows = [(i, "same" if i % 3 == 0 else f"t{i}") for i in range(900)]
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.exact_classes(spark.createDataFrame(rows, "doc_id long, text string").repartition(5)).collect()}
    assert got == {i: (897, 300, i == 897) if i % 3 == 0 else (i, 1, True) for i in range(900)}


# 10 archives


def test_archives_with_repeated_rows_and_null_ids(spark):
    rows = [(2, "u", "x"), (2, "u", "x"), (1, "v", "x"), (None, "w", "x"), (None, "a", "y"), (None, "b", "y"), (7, "c", None), (9, "c", ""), (4, "d", "z")]
    path = Scratch(spark).path("w")
    warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3), path)
    got = warc.read_captures(spark, path).collect()
    of = lambda n, size: sorted((r["page_id"] or 0, r["record_type"], r["refers_to"]) for r in got if r["payload_digest"] == n and r["payload_bytes"] == size)
    sha = lambda t: base64.b32encode(hashlib.sha1(t).digest()).decode()
    key = lambda r: (r[0], r[1], r[2] or 0)
    assert sorted(of(sha(b"x"), 1), key=key) == [(0, "revisit", 2), (1, "revisit", 2), (2, "response", None), (2, "revisit", 2)]
    assert sorted(x[1] for x in of(sha(b"y"), 1)) == ["response", "revisit"]
    assert of(sha(b""), 0) == [(7, "revisit", 9), (9, "response", None)] and of(sha(b"z"), 1) == [(4, "response", None)]
    texts = "".join(r[0] for r in spark.read.option("wholetext", True).text(path).collect())
    ids = re.findall(r"WARC-Record-ID: <([^>]+)>", texts)
    assert len(ids) == len(set(ids)) == len(rows) and set(re.findall(r"WARC-Refers-To: <([^>]+)>", texts)) <= set(ids)


def test_index_merges_one_run_an_archive(spark):
    rows = [(i, f"http://h{(i * 7919) % 400}.org/{i % 3}", f"p{i}") for i in range(400)]
    path = Scratch(spark).path("w")
    warc.write_archives(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4), path, records_per_file=20)
    captures = warc.read_captures(spark, path)
    runs = captures.mapInArrow(lambda bs: (pa.RecordBatch.from_arrays([pa.array([len(warc.pieces(list(zip(*(c.to_pylist() for c in b.columns), strict=True))))])], ["n"]) for b in bs if b.num_rows), "n long")
    assert 1 < sum(r["n"] for r in runs.collect()) <= captures.select("file").distinct().count() == 20
    for kw in ({}, {"run_rows": 30, "in_memory": 2}):
        merged = [tuple(r) for r in warc.merge_index(captures, **kw).collect()]
        assert merged == sorted((tuple(r) for r in captures.collect()), key=warc._order)
    some = [tuple(r) for r in captures.collect()]
    assert len(warc.pieces(some)) > 10 and len(warc.pieces(some, 5)) == 1 and sorted(sum(warc.pieces(some), [])) == sorted(some)


def test_loser_tree():
    rng = random.Random(1)
    for k in range(9):
        runs = [sorted(rng.choices(range(50), k=rng.randrange(0, 12))) for _ in range(k)]
        assert list(warc.LoserTree([iter(r) for r in runs], lambda x: x)) == sorted(sum(runs, []))


def test_archives_round_trip(spark):
    rows = [(1, "http://www.A.org/x#f", "<p>\r\n\r\nWARC/1.1</p>"), (2, "https://b.a.org/?q", "é"), (3, "https://b.a.org/?q", "é"), (4, None, None), (5, "http://bad\r\nurl", ""), (6, "http://a.org:80/x", "z" * 300_000)]
    x = spark.createDataFrame(rows, "page_id long, url string, html string")
    path = Scratch(spark).path("w")
    warc.write_archives(x, path, records_per_file=2)
    got = {r["page_id"]: r for r in warc.read_captures(spark, path).collect()}
    assert {i: (r["payload_bytes"], r["record_type"], r["refers_to"]) for i, r in got.items()} == {1: (19, "response", None), 2: (2, "revisit", 3), 3: (2, "response", None), 4: (0, "revisit", 5), 5: (0, "response", None), 6: (300_000, "response", None)}
    assert got[1]["url_key"] == got[6]["url_key"] == "org,a)/x"
    merged = warc.merge_index(warc.read_captures(spark, path), run_rows=2, in_memory=1).collect()
    assert [r["url_key"] for r in merged] == sorted(r["url_key"] for r in got.values())
    empty = Scratch(spark).path("w")
    warc.write_archives(x.limit(0), empty)
    assert warc.merge_index(warc.read_captures(spark, empty)).count() == 0


# the pipeline


def test_pipeline_against_plain_stages(spark, docs):
    import corpus_pipeline

    labels = spark.read.parquet(f"{SF}/labels.parquet").select("doc_id", "quality")
    m = quality.fit_from(docs.select("doc_id", "text"), labels)
    rows = {r["doc_id"]: r["text"] for r in quality.score(docs.select("doc_id", "text"), m).where("predicted = 1").collect()}
    last = {}
    for i, t in rows.items():
        last[t] = max(last.get(t, i), i)
    rows = {i: t for t, i in last.items()}
    rows = {i: rows[i] for i, (_, c) in brute_classes(list(rows.items())).items() if c == i}
    items = [tuple(r) for r in spark.read.parquet(f"{SF}/benchmark.parquet").select("item_id", "text").collect()]
    rows = {i: t for i, t in rows.items() if not brute_hits(t, items)[1]}
    out = corpus_pipeline.run(spark, SF)
    got = {r["doc_id"]: r["n"] for r in out.groupBy("doc_id").agg(F.sum("length").alias("n")).collect()}
    assert got == {i: len(e) + 1 for i, e in zip(rows, encodings(list(rows.values())), strict=True)}


def shuffle_files(spark):
    """Names of the shuffle files that the session holds on disk."""
    blocks = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    return {f for d in blocks.localDirs() for _, _, files in os.walk(d.getPath()) for f in files if f.startswith("shuffle_")}


def test_kept_tables_leave_no_shuffle_files(spark):
    """The shuffles of a join and an aggregate go with the write; its frame can be run again, and the session's setting is as before."""
    before = spark.conf.get(RELEASE, None)
    rows = spark.range(20_000).withColumn("g", F.col("id") % 700)
    df = rows.groupBy("g").count().hint("merge").join(rows.hint("merge"), "g").groupBy("count").agg(F.sum("id").alias("s"))
    old = shuffle_files(spark)
    kept = Scratch(spark).keep(df, "sums")
    assert not shuffle_files(spark) - old
    assert sorted(kept.collect()) == sorted(df.collect()) == sorted(Scratch(spark).keep(df, "sums").collect())
    with pytest.raises(Exception):
        Scratch(spark).keep(rows.repartition(3).select(F.raise_error(F.lit("no"))), "bad")
    assert spark.conf.get(RELEASE, None) == before
