"""What leaves early in the similarity join and the passage search must never be part of a result: filters against brute force, and rows that repeat an id."""

from __future__ import annotations

import itertools
import random
import re

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from veilgrid.llm import common, jaccard, passages


@given(st.integers(1, 400), st.integers(1, 400))
@settings(max_examples=300, deadline=None)
def test_wanted_classes_never_ask_for_too_much(n, m):
    if 100 * min(n, m) < jaccard.NEEDED * max(n, m):
        return
    one = np.array([n])
    k = int(jaccard.size_class(np.array([m]))[0] - jaccard.size_class(one)[0]) + jaccard.REACH
    assert 0 <= k <= 2 * jaccard.REACH
    assert jaccard.wanted_classes(one)[0, k] <= jaccard._needed_shared(one, np.array([m]))[0]


def test_partner_classes_against_a_loop():
    rnd = random.Random(3)
    h = np.sort(np.array([rnd.randrange(40) for _ in range(300)], dtype=np.int64))
    n = np.array([rnd.choice((5, 6, 7, 40, 45, 300)) for _ in h])
    comp = np.array([rnd.randrange(6) for _ in h], dtype=np.int64)
    got = jaccard.partner_classes(h, n, comp)
    cls = jaccard.size_class(n)
    for i in range(len(h)):
        want = 0
        for j in np.flatnonzero((h == h[i]) & (comp != comp[i])):
            d = int(cls[j] - cls[i]) + jaccard.REACH
            if 0 <= d <= 2 * jaccard.REACH:
                want |= 1 << d
        assert int(got[i]) == want


@given(st.lists(st.integers(-(2**62), 2**62), max_size=50))
@settings(max_examples=200, deadline=None)
def test_packing_round_trip(values):
    x = np.array(values, dtype=np.int64)
    assert passages.unpack(passages.pack(x)).tolist() == values
    u = x.view(np.uint64) >> np.uint64(24)
    assert passages.unplane(passages.plane(u, 5)).tolist() == u.tolist()


def test_dense_keeps_every_stretch_with_seeds_enough():
    rnd = random.Random(5)
    for _ in range(150):
        n = rnd.randrange(60, 260)
        share = rnd.choice((0.05, 0.15, 0.25, 0.4))
        at = [i for i in range(n - passages.SEED + 1) if rnd.random() < share]
        if not at:
            continue
        kept = dict(zip(at, passages.dense(np.array(at)).tolist(), strict=True))
        seeds = np.zeros(n + 1, dtype=int)
        seeds[at] = 1
        upto = np.concatenate([[0], np.cumsum(seeds)])
        for a in range(0, n - passages.LEAST_WORDS + 1):
            for b in range(a + passages.LEAST_WORDS, n + 1):
                edits = (b - a) * (100 - passages.LEAST_AGREE) // 100
                if upto[max(a, b - passages.SEED + 1)] - upto[a] >= (b - a) - passages.SEED + 1 - passages.SEED * edits:
                    assert all(kept[x] for x in at if a <= x <= b - passages.SEED), (a, b)


def test_best_chain_against_all_chains():
    rnd = random.Random(7)
    for _ in range(60):
        anchors = sorted((rnd.randrange(40), rnd.randrange(40), rnd.choice((0, 0, 3)), rnd.randrange(1, 4)) for _ in range(rnd.randrange(1, 8)))
        at, there, span, count = map(list, zip(*anchors, strict=True))

        def worth(c):
            total = 0.0
            for i, m in enumerate(c):
                total += passages.WORTH * count[m]
                if i:
                    p = c[i - 1]
                    if at[p] + span[p] >= at[m] or there[p] + span[p] >= there[m]:
                        return None
                    total -= passages.GAP_COST * (at[m] - at[p] - span[p] + there[m] - there[p] - span[p])
            return total

        best = max(w for k in range(1, len(at) + 1) for c in itertools.combinations(range(len(at)), k) if (w := worth(c)) is not None)
        assert worth(passages.chains(at, there, span, count)[0]) == pytest.approx(best)


def words(rnd, n):
    return [f"w{rnd.randrange(10**9)}" for _ in range(n)]


def test_buckets_that_come_in_several_calls(spark, monkeypatch):
    """With next to no room in a bucket the same documents are found to repeat."""
    rnd = random.Random(9)
    shared = words(rnd, 80)
    texts = [words(rnd, 30) + shared + words(rnd, 30) for _ in range(30)] + [words(rnd, 120) for _ in range(10)]
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string").repartition(5)
    found = {r.doc_id for r in passages.passages(spark, docs).collect()}
    monkeypatch.setattr(passages, "MOST", 100)
    monkeypatch.setattr(passages, "FLUSH", 300)
    small = passages.passages(spark, docs).collect()
    assert found == {r.doc_id for r in small} == set(range(1, 30))
    assert all(r.source_id < r.doc_id and r.n_words >= 80 for r in small)


def test_passages_of_rows_that_share_an_id(spark):
    rnd = random.Random(11)
    shared, lone, other = words(rnd, 60), words(rnd, 120), words(rnd, 90)
    rows = [(1, " ".join(words(rnd, 20) + shared), "a"), (5, " ".join(shared + words(rnd, 70)), "b"), (5, " ".join(lone), "c"), (9, " ".join(other), "d"), (9, " ".join(other), "d")]
    out = {r.name: r.text for r in passages.stage(spark, spark.createDataFrame(rows, "doc_id long, text string, name string"), "").collect()}
    assert out["c"] == rows[2][1]  # the unrelated text of the same id is left alone
    assert out["d"] == rows[3][1]  # equal rows are one document, no repeat of each other
    assert sum(" ".join(shared) in out[n] for n in "ab") == 1


def test_groups_of_rows_that_share_an_id(spark):
    rnd = random.Random(13)
    a, b = words(rnd, 40), words(rnd, 40)
    near = [*a[:39], "changed"]
    rows = [(1, " ".join(a), 1), (1, " ".join(b), 2), (2, " ".join(near), 3), (3, " ".join(b), 4), (4, "", 5), (4, None, 6), (None, " ".join(a), 7), (1, " ".join(a).upper(), 8)]
    out = jaccard.stage(spark, spark.createDataFrame(rows, "doc_id long, text string, sid int"), "")
    assert out.columns == ["doc_id", "text", "sid"]
    kept = {r.sid for r in out.collect()}
    assert {2, 5, 6, 7} <= kept and not {3, 4} & kept and len({1, 8} & kept) == 1


def test_extension_takes_short_runs_word_by_word(monkeypatch):
    """The best prefix alignment as a plain search finds it, with no array made for runs of a few words."""
    made, find = [], np.flatnonzero
    monkeypatch.setattr(passages.np, "flatnonzero", lambda x: made.append(1) or find(x))
    rng = np.random.default_rng(5)
    for _ in range(60):
        x = rng.integers(0, 1000, 40).astype(np.uint32)
        y = x.copy()
        y[4::9] += 1000
        y = np.delete(y, rng.integers(0, 40, 2))
        i, j, edits = passages.extend(x, y)
        score = max(min(a, b) - passages.EDIT_COST * passages.distance(x[:a], y[:b]) for a in range(len(x) + 1) for b in range(max(0, a - 4), min(len(y), a + 4) + 1))
        assert passages.distance(x[:i], y[:j]) == edits and min(i, j) - passages.EDIT_COST * edits == score
    assert not made


def test_sets_of_a_column_without_an_object_for_each_word(monkeypatch):
    """Words as bytes.split() tells them, a shingle for each distinct run of words, and the library asked for none of the short words."""
    asked, digest = [], common.xxhash.xxh3_64_intdigest
    monkeypatch.setattr(common.xxhash, "xxh3_64_intdigest", lambda x: asked.append(len(x)) or digest(x))
    rnd = random.Random(17)
    pieces = ["a", "B", "b", "é", "日本語", " ", " ", "\t", "\n", "\x0b", "\r", "\x1c", "\x85", "\u3000", "\0", "seven77", "eight888", "fifteen15151515", "sixteen161616161", "seventeen17171717", "L" * 70]
    texts = [None, "", " ", "a", "a\0", *("".join(rnd.choice(pieces) for _ in range(rnd.randrange(60))) for _ in range(400)), None]
    words = [common.words_of(t) for t in texts]
    kinds = {w for own in words for w in own}
    sets = [jaccard.text_set(t) for t in texts]
    assert asked and min(asked) > 64
    assert len({int(jaccard.text_set(w.decode())[0]) for w in kinds}) == len(kinds)
    for own, got in zip(words, sets, strict=True):
        assert len(got) == (len({tuple(own[i : i + 5]) for i in range(max(1, len(own) - 4))}) if own else 0)
    column = pa.array(["cut off", *texts, "as well"])[1:-1]
    values, n = jaccard.text_sets(column)
    assert n.tolist() == [len(x) for x in sets] and values.tolist() == np.concatenate(sets).tolist()
    assert jaccard.set_ids(values, n)[n > 0].tolist() == [jaccard.set_id(x) for x in sets if len(x)]
    some = np.unique(values)[::3]
    counts = {x: rnd.randrange(3, 9) for x in some.tolist()}
    order = jaccard.Order(some, np.array(list(counts.values())))
    want = [sorted(x.tolist(), key=lambda v: (v in counts, counts.get(v, 0))) for x in sets]
    assert order.apply_all(values, n).tolist() == [v for x in want for v in x]


def test_runs_of_a_batch_are_looked_at_together(monkeypatch):
    """The size classes that components meet in runs, for a batch of many runs at once, as for each run alone."""
    rnd = random.Random(19)
    rows = sorted((rnd.randrange(200), rnd.randrange(10**6), rnd.choice((5, 6, 40, 45)), rnd.randrange(4)) for _ in range(900))
    h, sid, n, comp = (np.array(x, dtype=np.int64) for x in zip(*rows, strict=True))
    table = pa.table({"h": h, "sid": sid, "n": pa.array(n, pa.int32()), "comp": comp})
    calls, classes = [], jaccard.partner_classes
    want = {}
    for at in np.split(np.arange(len(h)), np.flatnonzero(np.diff(h)) + 1):
        want |= {(int(h[i]), int(sid[i])): int(m) for i, m in zip(at, classes(h[at], n[at], comp[at]), strict=True) if m}
    monkeypatch.setattr(jaccard, "partner_classes", lambda *x: calls.append(1) or classes(*x))
    monkeypatch.setattr(jaccard, "map_arrow", lambda rows, run, schema: run)
    out = pa.Table.from_batches(jaccard._apart(None)(iter(table.to_batches(max_chunksize=300))))
    assert {(a, b): m for a, b, m in zip(out["h"].to_pylist(), out["sid"].to_pylist(), out["met"].to_pylist(), strict=True)} == want
    assert len(calls) <= 4


def test_stage_leaves_texts_where_they_are(spark):
    """However small Spark's own limit of a broadcast, documents are told from what goes without a shuffle of their texts."""
    rnd = random.Random(23)
    own = words(rnd, 40)
    rows = [(1, " ".join(own)), (2, " ".join(own[:39])), (3, " ".join(words(rnd, 40))), (3, " ".join(words(rnd, 40)))]
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        out = jaccard.stage(spark, spark.createDataFrame(rows, "doc_id long, text string"), "")
        assert sorted(r.doc_id for r in out.collect()) == [1, 3, 3]
        plan = out._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
    assert "BroadcastHashJoin [doc_id#" in plan
    assert not re.search(r"SortMergeJoin [^\n]*\[_veilgrid_doc#\d+L\]", plan)
