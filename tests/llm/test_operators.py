"""The training-data operators against plain versions, on messy rows: nulls, empty and long texts, ties, repeated rows, clashing columns, empty tables."""

from __future__ import annotations

import collections
import hashlib
import itertools
import random
import zlib

import numpy as np
from veilgrid import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from veilgrid.llm import bpe_automaton, common, jaccard, keyed_index, language, packing, passages, quality, separator_scan, token_files, vectors, warc

DOC = "doc_id long, text string, lang string, source string, n_chars long"
CLASH = "n long, h long, sid long, id long, role int, kind int, salt int, bucket int, weight int, cell string, spans string"
WORDS = "the of and to in is that for it as was with be by on not he his but at are this have from or had an they which one you were all".split()


def words(rnd, n):
    return [rnd.choice(WORDS) + rnd.choice(["", "ing", "ed", "er", "s"]) + rnd.choice(["", "", "ab", "co", "du"]) for _ in range(n)]


def messy(seed=1):
    """(doc_id, text) rows with every awkward case; groups of near copies and shared passages among them."""
    rnd = random.Random(seed)
    rows = []
    base = [words(rnd, rnd.randint(60, 150)) for _ in range(12)]
    passage = words(rnd, 70)
    for i, w in enumerate(base):
        rows.append((10 * i, " ".join(w)))
        near = list(w)
        near[len(near) // 2] = "changed"
        rows.append((10 * i + 1, " ".join(near)))
        if i % 3 == 0:
            rows.append((10 * i + 2, " ".join(w)))
            rows.append((10 * i + 3, " ".join(words(rnd, 80) + passage + words(rnd, 40))))
    rows += [(500, None), (501, ""), (502, "   \n\t "), (503, "two words"), (504, "two  words\n"), (505, "1234 !!! ###"), (506, " ".join(words(rnd, 30000))), (507, "x" * 70000), (508, "a b c d a b c d " * 40), (509, "line one is here\nline one is here\n\nline two & more")]
    rows += [(None, "a row without an id " * 20), (None, None), (510, rows[0][1]), (510, rows[0][1])]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en" if k % 2 else None, None if k % 5 == 0 else "s", None if t is None else len(t), *[None] * 11) for k, (i, t) in enumerate(messy())]
    return spark.createDataFrame(rows, f"{DOC}, {CLASH}").repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


def rows_of(df, *cols):
    return sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)


# ---------------------------------------------------------------- 1: automaton


def test_automaton_accepts_exactly_the_correct_tokenizations():
    merges = [(b"a", b"a"), (b"a", b"b"), (b"aa", b"ab"), (b"b", b"b"), (b"ab", b"bb")]
    tokens = {t: i for i, t in enumerate([b"a", b"b", b"aa", b"ab", b"aaab", b"bb", b"abbb"])}

    def plain(word):
        parts = [word[i : i + 1] for i in range(len(word))]
        for u, v in merges:
            i = 0
            while i < len(parts) - 1:
                if parts[i] == u and parts[i + 1] == v:
                    parts[i : i + 2] = [u + v]
                i += 1
        return [tokens[p] for p in parts]

    a = bpe_automaton.TokenAutomaton(tokens, merges)
    for n in range(1, 9):
        for word in itertools.product(b"ab", repeat=n):
            word = bytes(word)
            assert a.encode(word) == plain(word), word
            # Every other way to spell the word has a missing arc.
            spelled = a.encode(word)
            assert all(a.arc(x, y) for x, y in zip(spelled, spelled[1:], strict=False))
    with pytest.raises(ValueError):
        a.encode(b"ac")


def test_bpe_digests_equal_the_library(docs, empty):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    lib = Tokenizer.from_file(path)
    want = []
    for i, t in messy():
        ids = lib.encode(t or "", add_special_tokens=False).ids
        want.append((i, len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256(lib.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
    assert rows_of(bpe_automaton.digests(docs, path), "doc_id", "n_tokens", "ids_sha256", "decoded_sha256") == sorted(want, key=repr)
    assert bpe_automaton.digests(empty, path).count() == 0
    one = bpe_automaton.tokenizer(path)
    for text in ["<|endoftext|>", "a<|endoftext|> b", "  two  spaces ", "é ñ 日本", "don't we'll", "\x00\x1c\u0085x", "a" * 300]:
        ids = np.frombuffer(one.encode(text), dtype="<u4").tolist()
        assert ids == lib.encode(text, add_special_tokens=False).ids
        assert one.decode(one.encode(text)) == lib.decode(ids, skip_special_tokens=False)
    assert one.decode(np.array([162], dtype="<u4").tobytes()) == lib.decode([162], skip_special_tokens=False)


def test_bpe_round_trip_frames(spark):
    df = spark.createDataFrame([(1, "some text é"), (2, None)], "key long, text string")
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    back = bpe_automaton.decode(bpe_automaton.encode(df, path, "key"), path, "key")
    assert rows_of(back, "key", "text") == [(1, "some text é"), (2, "")]


# ---------------------------------------------------------------- 2: vectors


@pytest.mark.parametrize("index", [True, False])
def test_vectors_against_brute_force(spark, monkeypatch, index):
    if not index:  # an audit that no build passes, so that blocks are compared in full
        monkeypatch.setattr(vectors, "TRIES", 1)
        monkeypatch.setattr(vectors, "BLOCK", 100)
        monkeypatch.setattr(vectors, "LEAST_RECALL", 1.1)
    rng = np.random.default_rng(3)
    rows = []
    for i in range(300):
        rows.append((i, rng.normal(size=16).astype(float).tolist(), i % 3))
    for i in range(300, 900):  # one group of near copies that spans several blocks would be: all near one vector
        rows.append((i, (np.array(rows[0][1]) + 0.01 * rng.normal(size=16)).tolist(), 0))
    rows += [(900, rows[5][1], 2), (901, rows[5][1], 2), (902, rows[5][1], 1), (903, None, 1), (904, [0.0] * 16, 1), (905, [float("nan")] * 16, 1), (906, [None, *[1.0] * 15], 1), (907, rows[6][1], None), (908, rows[6][1], None), (None, rows[7][1], 1), (909, [1e300] * 16, 1), (910, [2e300] * 16, 1), (911, [1.0] * 4, 1), (912, [], 1), (913, [float("inf")] * 16, 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").selectExpr("*", "1 AS id", "'x' AS cell", "2 AS weight")

    usable = [(v, l, e) for v, e, l in rows if v is not None and l is not None and e and all(x is not None and np.isfinite(x) for x in e) and any(e)]
    links = collections.Counter()
    up = {v: v for v, *_ in rows if v is not None}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    u = {v: vectors.unit(np.array([e]))[0] for v, _, e in usable}
    for (a, la, ea), (b, lb, eb) in itertools.combinations(usable, 2):
        if la == lb and len(ea) == len(eb) and u[a] @ u[b] >= 0.98:
            links[a] += 1
            links[b] += 1
            x, y = root(a), root(b)
            up[max(x, y)] = min(x, y)
    want = [(v, links[v], root(v), root(v) == v) if v is not None else (None, 0, None, None) for v, *_ in rows]
    out = vectors.near_duplicates(spark, df)
    got = rows_of(out, "vec_id", "n_links", "component_id", "kept")
    assert got == sorted(want, key=repr)
    assert out.first().recall >= 0.98
    none = vectors.near_duplicates(spark, df.limit(0))
    assert none.count() == 0


def test_graph_search_finds_what_is_in_range():
    rng = np.random.default_rng(0)
    x = vectors.unit(np.concatenate([rng.normal(size=(200, 8)), np.repeat(rng.normal(size=(4, 8)), 50, axis=0) + 0.02 * rng.normal(size=(200, 8))]))
    lists = vectors.graph(x)
    assert (lists < len(x)).all() and ((lists >= 0).sum(1) <= vectors.DEGREE).all()
    truth = x @ x.T >= 0.98
    found = vectors.search(x, lists, x)
    assert not (found & ~truth).any()
    assert (found & truth).sum() >= 0.98 * truth.sum()


# ---------------------------------------------------------------- 3: language


def test_language_mixture(spark, docs, empty, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    model = language.train(d)
    got = language.predict(d, model).join(d.select("doc_id", "lang"), "doc_id").where("held_out and lang is not null").select("lang", "lang_pred").collect()
    assert len(got) > 20 and np.mean([r.lang == r.lang_pred for r in got]) > 0.95
    assert all((zlib.crc32(str(r.doc_id).encode()) % 5 == 0) == r.held_out for r in language.predict(d, model).collect())
    out = {r.doc_id: r for r in language.predict(docs, model).collect() if r.doc_id is not None}
    assert out[500].lang_pred == out[501].lang_pred == out[505].lang_pred == "und" and out[500].score == 0.0
    assert all(0 <= r.score <= 1 for r in out.values())
    assert language.predict(docs, language.train(empty)).where("lang_pred <> 'und'").count() == 0
    kept = language.keep(docs, model)
    assert kept.columns == docs.columns and {500, 501, 505}.isdisjoint({r.doc_id for r in kept.collect()})
    assert language.stage(spark, empty, sf).count() == 0


def test_mixture_finds_two_languages():
    counts = np.zeros((2, language.BUCKETS))
    for row, text in enumerate(["der hund und die katze gehen nicht in das haus " * 30, "the dog and the cat do not go into that house " * 30]):
        at, n = language.grams(text)
        counts[row, at] = n
    m = language.Mixture(["de", "en"], counts)
    names, scores, shares = m.predict(["der hund und das haus " * 20 + "the dog and that house " * 20, "the cat " * 20, None])
    assert min(shares[0]) > 0.3 and names[1:] == ["en", "und"] and scores[1] == 1.0


def test_mixture_sets_against_plain_sums():
    rng = np.random.default_rng(11)
    counts = np.zeros((6, language.BUCKETS))
    for row in range(6):
        counts[row, rng.choice(language.BUCKETS, 300, replace=False)] = rng.integers(1, 50, 300)
    m = language.Mixture(list("abcdef"), counts)
    profiles = []
    for langs in [(0,), (1, 4), (0, 2, 5), (0, 1, 2, 3), (0, 1, 2, 3, 4, 5)]:
        drawn = np.concatenate([rng.choice(language.BUCKETS, 400, p=counts[x] / counts[x].sum()) for x in langs])
        profiles.append(np.unique(drawn, return_counts=True))
    got = m.infer(profiles)
    prob = ((counts + 0.5) / (counts + 0.5).sum(1, keepdims=True)).T
    for langs, (at, n), row in zip([{0}, {1, 4}, {0, 2, 5}, {0, 1, 2, 3}, set(range(6))], profiles, got, strict=True):
        p = prob[at]

        def em(pi, steps, p=p, n=n):
            for _ in range(steps):
                w = p * pi
                pi = (w / w.sum(1, keepdims=True) * n[:, None]).sum(0) / n.sum()
            return pi

        first = em(np.full(6, 1 / 6), language.STEPS)
        tried = []
        for k in range(1, 7):
            pi = np.zeros(6)
            top = np.argsort(-first, kind="stable")[:k]
            pi[top] = np.maximum(first[top], 1e-6)
            pi = em(pi / pi.sum(), language.REFINE if k > 1 else 0)
            tried.append(((n * np.log(p @ pi)).sum() - k * language.PENALTY * np.log(n.sum()), pi))
        best = max(tried, key=lambda x: x[0])[1]
        assert {i for i in range(6) if row[i] > 0} == langs
        assert np.allclose(row, best, atol=1e-3)


# ---------------------------------------------------------------- 4: passages


def test_passages_against_planted_ones(spark, docs, empty):
    got = passages.passages(spark, docs).collect()
    pairs = {(r.doc_id, r.source_id) for r in got}
    for i in range(12):
        assert (10 * i + 1, 10 * i) in pairs  # near copies
    assert {(33, 3), (63, 3), (93, 3)} <= pairs  # the shared passage
    assert (510, 0) in pairs
    assert all(r.source_id < r.doc_id and r.n_words >= 50 for r in got)
    assert not {500, 501, 502, 503, 506, 507} & {r.doc_id for r in got}
    text = dict(messy())
    for r in got:
        x, y = (common.words_of(text[d])[a:b] for d, a, b in ((r.doc_id, r.start, r.end), (r.source_id, r.source_start, r.source_end)))
        assert len(set(x) & set(y)) >= 0.7 * len(set(x))
    assert passages.passages(spark, empty).count() == 0
    out = passages.stage(spark, docs, "")
    assert out.columns == docs.columns
    left = {r.doc_id: r for r in out.collect() if r.doc_id is not None}
    assert 2 not in left and len(left[33].text.split()) < 130 and left[33].n_chars == len(left[33].text)
    assert left[3].text == text[3] and left[500].text is None and left[501].text == ""


def test_chains_and_extension():
    assert passages.chains([0, 10, 20, 21], [5, 15, 25, 3]) == [[0, 1, 2], [3]]
    best = passages.chains([0, 1, 1, 2], [0, 1, 5, 2])[0]
    assert best == [0, 1, 3]
    x = np.arange(100)
    assert passages.extend(x, x) == (100, 100, 0)
    y = np.concatenate([x[:40], [999], x[41:]])
    assert passages.extend(x, y) == (100, 100, 1)
    z = np.delete(x, [30, 31])
    assert passages.extend(x, z) == (100, 98, 2)
    assert passages.extend(x, np.arange(1000, 1100))[2] == 0
    assert passages.extend(np.zeros(0, dtype=int), x) == (0, 0, 0)
    assert passages.without("a b  c\nd e", [(1, 3)]) == "a d e"
    assert passages.without("a b c", [(0, 2), (1, 3)]) == ""


def test_passages_behind_a_gap(spark):
    """A gap that one extension does not bridge, between two parts of one chain, against the whole table of edit distances."""
    rnd = random.Random(41)
    new = lambda n: [f"w{rnd.randrange(10**9)}" for _ in range(n)]
    a, b, c, d, e, f = new(30), new(500), new(120), new(120), new(40), new(40)
    texts = [a + b, a + new(15) + b, c + new(40) + d, c + new(60) + d, e + f, e + new(15) + f, new(60) + c + new(30), new(20) + c + d[:90] + new(25)]
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    got = passages.passages(spark, docs).collect()
    assert {(r.doc_id, r.start, r.end) for r in got if r.source_id == 0} == {(1, 0, 545)}
    assert {(r.doc_id, r.source_id, r.start, r.end, r.edits) for r in got if r.source_id == 4} == {(5, 4, 0, 95, 15)}
    for doc, source, spans in ((3, 2, [(0, 120), (180, 300)]), (6, 2, [(60, 180)]), (7, 2, [(20, 140), (140, 230)])):
        mine = {w for r in got if (r.doc_id, r.source_id) == (doc, source) for w in range(r.start, r.end)}
        assert all(set(range(*s)) <= mine for s in spans), doc
    for r in got:
        x, y = np.array(texts[r.doc_id][r.start : r.end]), np.array(texts[r.source_id][r.source_start : r.source_end])
        table = [[max(i, j) if not i or not j else 0 for j in range(len(y) + 1)] for i in range(len(x) + 1)]
        for i, j in itertools.product(range(1, len(x) + 1), range(1, len(y) + 1)):
            table[i][j] = min(table[i - 1][j - 1] + (x[i - 1] != y[j - 1]), table[i - 1][j] + 1, table[i][j - 1] + 1)
        assert table[-1][-1] <= r.edits <= 0.25 * max(len(x), len(y))


def test_passages_of_lines_that_occur_singly_before(spark):
    """Lines from ten earlier documents, and halves from two, make passages of two later ones."""
    rnd = random.Random(43)
    new = lambda n: [f"w{rnd.randrange(10**9)}" for _ in range(n)]
    lines, halves = [new(15) for _ in range(10)], [new(40) for _ in range(2)]
    texts = [new(60) + x + new(60) for x in lines + halves]
    texts += [new(30) + sum(lines, []) + new(20), new(45) + sum(halves, []) + new(10), new(10) + sum(lines, []) + new(35), new(25) + sum(halves, []) + new(5)]
    near = sum(lines, [])
    for at in (37, 74, 111):
        near[at] = "changed"
    texts.append(new(15) + near + new(40))
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    got = {(r.doc_id, r.source_id, r.start, r.end, r.edits) for r in passages.passages(spark, docs).collect()}
    assert got == {(14, 12, 10, 160, 0), (15, 13, 25, 105, 0), (16, 12, 15, 165, 3)}


def test_windows_are_equal_exactly_where_words_are():
    hashes = common.word_hashes([b"%d" % x for x in np.random.default_rng(5).integers(0, 3, 3000)])
    at, h = passages.windows_of(hashes, 8)[0]
    words = {}
    for a, x in zip(at.tolist(), h.tolist(), strict=True):
        assert words.setdefault(x, hashes[a : a + 8].tobytes()) == hashes[a : a + 8].tobytes()
    assert len(words) == len(set(words.values())) < len(at)


def test_passages_at_the_agreement_promised(spark):
    """Every kth word changed, up to one in four: 48 texts against their originals."""
    rnd = random.Random(47)
    new = lambda n: [f"w{rnd.randrange(10**9)}" for _ in range(n)]
    rows = []
    for i in range(48):
        step, n = (8, 6, 5, 4)[i % 4], (60, 100)[i % 2 ^ i // 4 % 2]
        text = new(n)
        near = [f"c{i}_{k}" if k % step == step - 1 and k < n - 1 else w for k, w in enumerate(text)]
        rows += [(i, " ".join(new(40) + text + new(50))), (1000 + i, " ".join(new(70) + near + new(30)))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r for r in passages.passages(spark, docs).collect()}
    assert set(got) == {1000 + i for i in range(48)}
    assert all(r.source_id == r.doc_id - 1000 and r.start == 70 and r.source_start == 40 for r in got.values())


# ---------------------------------------------------------------- 5: WARC


def test_warc_round_trip(spark, tmp_path, empty):
    long = "é" * 300000
    rows = [(5, "http://a/x y", "z" * 120), (2, "http://a/1", "z" * 120), (3, None, "short"), (4, "u\r\nInjected: 1", "short"), (6, "u", None), (7, "u", ""), (8, "u", long), (9, "u", long), (None, "u", "z" * 120), (2, "http://a/1", "z" * 120), (11, "u", "z" * 99), (12, "u", "z" * 99)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 AS first", "'x' AS digest")
    manifest = warc.write(spark, df, f"file://{tmp_path}/w")
    want = []
    for i, _, h in rows:
        h = h or ""
        ids = [j for j, _, g in rows if (g or "") == h and j is not None]
        first = min(ids) if len(h.encode()) >= 100 and sum((g or "") == h for _, _, g in rows) > 1 else i
        want.append((i, len(h.encode()), hashlib.sha256(h.encode()).hexdigest(), "response" if first == i else "revisit", None if first == i else first))
    assert rows_of(warc.read_back(spark, manifest), "page_id", "payload_bytes", "payload_digest", "record_type", "refers_to") == sorted(want, key=repr)
    file = manifest.where("records > 0").first().file
    with open(file.removeprefix("file://"), "rb") as f:
        assert int.from_bytes(f.read(4), "little") == warc.DICTIONARY_FRAME
    none = warc.write(spark, df.limit(0), f"file://{tmp_path}/none")
    assert warc.read_back(spark, none).count() == 0


# ---------------------------------------------------------------- 6: packing


def test_boundaries_are_optimal():
    rnd = random.Random(2)
    for _ in range(30):
        lengths = sorted(rnd.sample(range(0, 40), rnd.randint(1, 8)))
        counts = [rnd.randint(1, 9) for _ in lengths]
        k = rnd.randint(1, 4)
        pad = lambda ends: sum(c * (min(e for e in ends if e >= n) - n) for n, c in zip(lengths, counts, strict=True))
        best = min(pad([*s, lengths[-1]]) for r in range(k) for s in itertools.combinations(lengths[:-1], r))
        got = packing.boundaries(np.array(lengths), np.array(counts), k)
        assert len(got) <= k and pad(got) == best
    assert packing.boundaries(np.zeros(0), np.zeros(0), 4) == []


def test_packing(spark, docs, empty):
    got = packing.pack(spark, docs, buckets=4, budget=1000, window=500).collect()
    total = collections.Counter()
    for r in got:
        total[r.doc_id] += r.n_tokens
    text = messy()
    assert total[506] == 30000 and total[500] == 0 and total[501] == 0
    assert sum(total.values()) == sum(len(common.words_of(t)) for _, t in text)
    assert all(r.n_tokens <= r.bucket <= 500 for r in got)
    places = [(r.bucket, r.batch, r.slot) for r in got]
    assert len(set(places)) == len(places)
    for (bucket, _), n in collections.Counter((r.bucket, r.batch) for r in got).items():
        assert n * bucket <= 1000
    assert packing.pack(spark, empty).count() == 0


# ---------------------------------------------------------------- 7: quality


def test_quality_counts(spark, docs, empty):
    labels = spark.createDataFrame([(i, q, 0) for i in range(0, 120, 10) for q in (1,)] + [(508, 0, 0), (509, 0, 0), (None, 1, 0), (10, None, 0)], "doc_id long, quality int, toxic int")
    field = quality.train(docs, labels)
    want = []
    for i, t in messy():
        w = common.words_of(t) and (t or "").encode().split()
        windows = collections.Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        inside = {k + d for k in range(len(w) - 2) if windows[tuple(w[k : k + 3])] > 1 for d in range(3)}
        lines = [x for x in (t or "").split("\n") if x.encode().split()]
        want.append((i, len(w), sum(len(x.decode()) for x in w), sum(c in quality.SYMBOLS for c in t or ""), len(lines) - len(set(lines)), len(inside), len(w) < 50 or 100 * len(inside) > 50 * len(w)))
    got = quality.label(docs, field)
    assert rows_of(got, "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed") == sorted(want, key=repr)
    assert got.where("base_failed and kept").count() == 0
    kept = quality.keep(docs, field)
    assert kept.columns == docs.columns
    assert rows_of(kept, "doc_id") == rows_of(got.where("kept"), "doc_id")
    assert quality.label(empty, quality.train(empty, labels)).count() == 0


def test_viterbi_is_the_best_labelling():
    rng = np.random.default_rng(1)
    for _ in range(50):
        n = int(rng.integers(1, 7))
        f = quality.LineField(np.zeros((1, 2)), rng.normal(size=(2, 2)))
        s = rng.normal(size=(n, 2))
        value = lambda y: sum(s[i, c] for i, c in enumerate(y)) + sum(f.moves[a, b] for a, b in zip(y, y[1:], strict=False))  # noqa: E731, B023
        best = max(itertools.product((0, 1), repeat=n), key=value)
        assert value([int(x) for x in f.viterbi(s)]) == pytest.approx(value(best))


def test_field_tells_boilerplate_from_content():
    rng = np.random.default_rng(0)
    make = lambda y: (np.column_stack([np.ones(8), rng.uniform(0.6, 1, 8) if y == 0 else rng.uniform(0, 0.3, 8), *[rng.uniform(0, 1, 8) for _ in range(quality.N_FEATURES - 2)]]), y)
    train = [make(i % 2) for i in range(80)]
    f = quality.LineField.fit(train)
    assert np.mean([np.mean(f.viterbi(x @ f.weights)) > 0.5 if y else np.mean(f.viterbi(x @ f.weights)) < 0.5 for x, y in [make(i % 2) for i in range(40)]]) == 1.0


# ---------------------------------------------------------------- 8, 10: token files


def test_perfect_hash():
    keys = np.unique(np.random.default_rng(0).integers(-(2**62), 2**62, 5000))
    h = keyed_index.PerfectHash(keys)
    assert sorted(h.slot(keys).tolist()) == list(range(len(keys)))
    index = keyed_index.KeyIndex.load(keyed_index.KeyIndex(keys, np.ones(len(keys), bool), np.arange(len(keys)) * 3, np.full(len(keys), 3)).dump())
    assert (index.starts[index.find(keys)] == np.arange(len(keys)) * 3).all()
    assert (index.find(keys + 1) >= 0).sum() <= 1 + np.isin(keys + 1, keys).sum()
    assert keyed_index.KeyIndex(np.zeros(0, np.int64), np.zeros(0, bool), np.zeros(0, np.int64), np.zeros(0, np.int64)).find(np.array([1])).tolist() == [-1]
    with pytest.raises(ValueError):
        keyed_index.PerfectHash(np.array([1, 1]))


def test_token_files(spark, docs, empty, tmp_path):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    manifest = token_files.write(spark, docs, path, 1, f"file://{tmp_path}/a")
    want, at = [], 0
    for i, t in sorted(messy(), key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, (r[1] or "").encode())):
        ids = np.array([*lib.encode(t or "", add_special_tokens=False).ids, 1], dtype="<u4")
        want.append((i, at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    assert rows_of(token_files.read_back(spark, manifest), "doc_id", "start", "n_tokens", "ids_crc32") == sorted(want, key=repr)
    found = token_files.lookup(spark, manifest, spark.createDataFrame([(503,), (500,), (77777,), (None,)], "doc_id long"))
    assert {r.doc_id: r.ids for r in found.collect()} == {503: [*lib.encode("two words", add_special_tokens=False).ids, 1], 500: [1]}
    assert token_files.read_back(spark, token_files.write(spark, empty, path, 1, f"file://{tmp_path}/b")).count() == 0


def test_piece_encoder_equals_the_library():
    for special in (False, True):
        one = token_files.PieceEncoder(_tokenizer_assets.path("word_bpe_49k.json"), special)
        for t in ["Don't STOP!!", "<|endoftext|>a <|startoftext|>", "É ß µ ª ²3 İ Σς", "日本 x́ a b\u0085c", "\x00\x1c", "'s's ''s", "a" * 200]:
            assert np.frombuffer(one.encode([t.encode()])[0], dtype="<u2").tolist() == one.lib.encode(t, add_special_tokens=False).ids


def test_token_counts(spark, docs, empty, tmp_path):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    lib.encode_special_tokens = True
    want = [(i, len(lib.encode(t or "", add_special_tokens=False).ids)) for i, t in messy()]
    assert rows_of(separator_scan.count_tokens(spark, docs, path, 49407, f"file://{tmp_path}/c", block_ids=1000), "doc_id", "n_tokens") == sorted(want, key=repr)
    assert separator_scan.count_tokens(spark, empty, path, 49407, f"file://{tmp_path}/d").count() == 0


def test_separator_scan(spark, tmp_path):
    rng = np.random.default_rng(4)
    files, stream = [], []
    for k, n in enumerate([0, 17, 64, 5, 33]):
        ids = rng.integers(0, 6, n).astype("<u2")
        (tmp_path / f"{k}.ids").write_bytes(ids.tobytes())
        files.append((k, f"file://{tmp_path}/{k}.ids", n, 2))
        stream += ids.tolist()
    df = spark.createDataFrame(files, "shard long, ids_file string, n_ids long, width int")
    for end in (0, 5, 99):
        want, begin = [], 0
        for i, x in enumerate(stream):
            if x == end:
                want.append((len(want), begin, i - begin, True))
                begin = i + 1
        if begin < len(stream):
            want.append((len(want), begin, len(stream) - begin, False))
        assert rows_of(separator_scan.scan(spark, df, end, block_ids=8), "doc_no", "start", "n_tokens", "ended") == sorted(want, key=repr)
    assert separator_scan.scan(spark, df.limit(0), 0).count() == 0


# ---------------------------------------------------------------- 9: Jaccard join


def plain_components(rows):
    sets = []
    for _, t in rows:
        w = common.words_of(t)
        k = min(5, len(w))
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if w else set())
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in itertools.combinations(range(len(rows)), 2):
        if rows[a][0] is not None and rows[b][0] is not None and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
            up[root(b)] = root(a)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[root(i)] = min(d, least.get(root(i), d))
    return [(d, len(sets[i]), None if d is None else least[root(i)]) for i, (d, _) in enumerate(rows)]


def test_jaccard_groups(spark, docs, empty):
    got = jaccard.groups(spark, docs)
    assert rows_of(got, "doc_id", "n_shingles", "component_id") == sorted(plain_components(messy()), key=repr)
    assert jaccard.groups(spark, empty).count() == 0
    kept = jaccard.stage(spark, docs, "")
    assert kept.columns == docs.columns
    ids = [r.doc_id for r in kept.collect()]
    assert sorted(i for i in ids if i is not None) == sorted({c for d, _, c in plain_components(messy()) if d is not None and d == c}) and ids.count(None) == 2


def test_jaccard_large_group_of_near_copies(spark):
    """Chained near copies and a frequent passage: whoever is linked is found, with runs far above the bounds for single tries."""
    rnd = random.Random(9)
    base, hot = words(rnd, 120), words(rnd, 30)
    rows = []
    for i in range(700):
        w = list(base)
        for _ in range(rnd.randint(0, 4)):
            w[rnd.randrange(len(w))] = f"x{rnd.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    rows += [(1000 + i, " ".join(words(rnd, 60) + hot)) for i in range(200)]
    chain = words(rnd, 100)
    for i in range(30):
        chain = [*chain[3:], *words(rnd, 3)]
        rows.append((2000 + i, " ".join(chain)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert rows_of(jaccard.groups(spark, df), "doc_id", "n_shingles", "component_id") == sorted(plain_components(rows), key=repr)


def test_trie_against_plain_sets():
    rng = np.random.default_rng(5)
    for _ in range(40):
        sets = [np.unique(rng.integers(0, 30, rng.integers(1, 25))).astype(np.uint64) for _ in range(20)]
        order = jaccard.Order(np.array([3, 7, 11], dtype=np.uint64), np.array([9, 5, 7]))
        ordered = [order.apply(s) for s in sets]
        probe = ordered[0]
        want = [i for i, s in enumerate(sets) if 100 * len(np.intersect1d(s, sets[0])) >= 75 * len(np.union1d(s, sets[0]))]
        assert sorted(jaccard.Trie(ordered).similar(probe)) == want


def test_components(spark):
    rng = random.Random(0)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(150)] + [(i, i + 1) for i in range(300, 340)] + [(5, 5)]
    up = {x: x for e in edges for x in e}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = sorted((root(a), root(b)))
        up[b] = a
    df = spark.createDataFrame(edges, "a long, b long")
    want = {x: root(x) for x in up if any(x in e and e[0] != e[1] for e in edges)}
    for one_task in (None, 0):
        assert {r.node: r.root for r in common.components(spark, df, one_task).collect()} == want
        assert common.components(spark, df.limit(0), one_task).count() == 0
