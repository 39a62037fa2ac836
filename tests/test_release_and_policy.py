"""Requests that are equal or of several levels, distances with units, preferences that nobody knows, and the streams of releases."""

from __future__ import annotations

import itertools

import pandas as pd
import pytest
from pyspark.sql import functions as F

from veilgrid.operators import matrices, policy, release, tree
from veilgrid.streaming import flows


def both_levels(spark):
    t = tree.hex_tree(spark)
    parts = [matrices.pack(matrices.exponential(tree.leaves_under(t, level), 3.0)).withColumn("privacy_l", F.lit(level)) for level in (1, 2)]
    return parts[0].unionByName(parts[1])


def test_equal_requests_are_all_answered_in_their_own_range(spark):
    requests = spark.createDataFrame([(u, leaf, 1 + u % 2, 0) for u in range(6) for leaf in range(0, 343, 9)] * 3, "user_id long, leaf long, privacy_l int, precision_l int")
    prior = spark.range(343).select(F.col("id").alias("leaf"), F.lit(1 / 343).alias("p"))
    gone = spark.createDataFrame([], "user_id long, leaf long")
    u = release.uniform_number(F.col("user_id"), F.col("leaf"))
    packed = both_levels(spark)
    for m in (packed, packed.drop("privacy_l")):  # the number of cells tells the level, too
        out = release.obfuscate(requests, m, prior, gone, u).collect()
        assert len(out) == requests.count()
        assert all(r.reported // 7**r.privacy_l == r.leaf // 7**r.privacy_l for r in out)


def test_users_with_the_same_cells_gone_share_their_chances(spark, monkeypatch):
    """Chances are made for each cell, levels and set of cells gone from the range, however many users ask; the answers are those of each user alone."""
    requests = spark.createDataFrame([(u, leaf, 1, 0) for u in range(40) for leaf in (0, 1, 8)], "user_id long, leaf long, privacy_l int, precision_l int")
    gone = spark.createDataFrame([(u, leaf) for u in range(40) for leaf in ((2, 3, 300 + u) if u % 2 else (9,))], "user_id long, leaf long")
    prior = spark.range(343).select(F.col("id").alias("leaf"), F.lit(1 / 343).alias("p"))
    kinds, made = [], release._chances
    monkeypatch.setattr(release, "_chances", lambda r, *rest: kinds.append(r.count()) or made(r, *rest))
    u = release.uniform_number(F.col("user_id"), F.col("leaf"))
    packed = both_levels(spark)
    got = {(r.user_id, r.leaf): r.reported for r in release.obfuscate(requests, packed, prior, gone, u).collect()}
    assert kinds == [6] and len(got) == 120
    for user in (0, 7):
        for r in release.obfuscate(requests.where(F.col("user_id") == user), packed, prior, gone, u).collect():
            assert got[r.user_id, r.leaf] == r.reported
    assert all(got[u, leaf] not in ((2, 3) if u % 2 else (9,)) for u, leaf in got)


def test_units_and_unknown_preferences(spark):
    assert [policy.distance_km(x) for x in ("500 m", "5km", "2", " 1 mile ")] == [0.5, 5.0, 2.0, policy.KM_PER_MILE]
    df = spark.createDataFrame([(x,) for x in (0.1, 0.5, 0.7, 400.0, 600.0)], "distance double")
    pref = lambda var, op, val: F.array(F.struct(F.lit(var).alias("var"), F.lit(op).alias("op"), F.lit(val).alias("val")))
    for text in ("500 m", "0.6 km", "0.3 miles", "1"):
        a = policy.compile_preference(("distance", "<=", text))
        b = policy.satisfied(pref("distance", "<=", text), {"distance": F.col("distance")})
        assert df.where(a != b).count() == 0
    for bad, says in ((("mood", "=", "good"), "unknown preference"), (("traffic", "=", "3"), "unknown preference"), (("distance", "~", "1 km"), "unknown operator"), (("distance", "<=", "far"), "no distance")):
        with pytest.raises(Exception, match=says):
            df.select(policy.satisfied(pref(*bad), {"distance": F.col("distance")}).alias("x")).collect()
    text = lambda **p: F.lit(__import__("json").dumps(p))
    good = text(privacy_l=2, precision_l=1, prefs=[{"var": "home", "op": "=", "val": "false"}])
    assert spark.range(1).select(policy.parse_column(good).alias("p")).select("p.privacy_l").first()[0] == 2
    for bad in (text(privacy_l=1, precision_l=1, prefs=[]), text(privacy_l=2, precision_l=0, prefs=[{"var": "mood", "op": "=", "val": "x"}])):
        with pytest.raises(Exception, match="no policy"):
            spark.range(1).select(policy.parse_column(bad).alias("p")).collect()


def test_conditions_of_the_moment(spark):
    leaves = tree.leaves_under(tree.hex_tree(spark), 0).select("leaf", "q", "r")
    users = spark.createDataFrame([(1, 1, 0, [("traffic", "<", "5"), ("weather", "!=", "rain"), ("reachable", "=", "true")])], "user_id long, privacy_l int, precision_l int, prefs array<struct<var:string,op:string,val:string>>")
    seen = spark.createDataFrame([], "user_id long, leaf long, home boolean, office boolean, outlier boolean")
    popular = spark.createDataFrame([], "leaf long, popular boolean")
    at = spark.createDataFrame([(1, 3, 0, 0)], "user_id long, leaf long, q long, r long")
    now = spark.createDataFrame([(0, 9.0, "sun", True), (1, 1.0, "rain", True), (2, 1.0, "sun", False), (3, 1.0, "sun", True), (4, None, "sun", True)], "leaf long, traffic double, weather string, reachable boolean")
    assert sorted(r.leaf for r in policy.evaluate(users, seen, popular, leaves, at, now).collect()) == [0, 1, 2]
    with pytest.raises(Exception, match="unknown preference"):
        policy.evaluate(users, seen, popular, leaves, at).collect()


def test_popular_hours(spark):
    c = spark.createDataFrame([(1, h) for h, n in ((8, 5), (9, 3), (23, 1)) for _ in range(n)], "leaf long, h int")
    assert {r.h: r.popular_hour for r in policy.popular_hours(c).collect()} == {8: True, 9: True, 23: False}


def test_secret_numbers(spark):
    df = spark.range(2000).withColumn("a", release.secret_number("one", F.col("id"))).withColumn("b", release.secret_number("two", F.col("id"))).toPandas()
    assert 0 <= df.a.min() and df.a.max() < 1 and abs(df.a.mean() - 0.5) < 0.03 and (df.a != df.b).all()
    assert df.a.equals(spark.range(2000).select(release.secret_number("one", F.col("id")).alias("a")).toPandas().a)


def stream_of(spark, folder, rows):
    df = spark.createDataFrame(rows, "event_id long, user_id long, t string, leaf long").select("event_id", "user_id", F.to_timestamp("t").alias("ts"), "leaf")
    df.coalesce(1).write.mode("append").parquet(folder)
    return spark.readStream.schema(df.schema).parquet(folder)


def test_cool_down_against_a_loop(spark, tmp_path):
    rows = [(i, i % 3, f"2024-01-0{1 + i % 4} {i * 7 % 24:02d}:{i * 13 % 60:02d}:00", i % 5) for i in range(120)] + [(500, 0, "2024-01-01 00:00:00", 1)] * 2
    stream = stream_of(spark, f"{tmp_path}/in", rows)
    got = sorted((r.user_id, str(r.ts), r.leaf) for r in flows.run_to_end(flows.cooled_down(stream), spark, f"{tmp_path}/out").collect())
    want = []
    for user, mine in itertools.groupby(sorted((u, pd.Timestamp(t), leaf) for _, u, t, leaf in rows), key=lambda x: x[0]):
        last = None
        for _, ts, leaf in mine:
            if last is None or (ts - last).total_seconds() >= 3600:
                want.append((user, str(ts), leaf))
                last = ts
    assert got == sorted(want)


def test_releases_by_batch_and_forest_version(spark, tmp_path):
    packed = matrices.pack(matrices.exponential(tree.leaves_under(tree.hex_tree(spark), 2), 3.0))
    first = [(i, i % 4, f"2024-01-01 {i:02d}:00:00", 7 * (i % 4)) for i in range(20)]
    stream = stream_of(spark, f"{tmp_path}/in", first)
    u = flows.once_an_epoch("key", "7 days")
    flows.released_to(stream, f"{tmp_path}/out", f"{tmp_path}/state", lambda: ("a", packed), 2, u)
    stream_of(spark, f"{tmp_path}/in", [(100 + i, i, "2024-01-01 05:30:00", 7 * i) for i in range(4)])
    flows.released_to(stream, f"{tmp_path}/out", f"{tmp_path}/state", lambda: ("b", packed), 2, u)
    flows.released_to(stream, f"{tmp_path}/out", f"{tmp_path}/state", lambda: ("c", packed), 2, u)
    out = spark.read.parquet(f"{tmp_path}/out").collect()
    assert len(out) == 24 and {(r.forest, r.event_id >= 100) for r in out} == {("a", False), ("b", True)}
    said = {}
    for r in out:  # one answer for a user, a place and an epoch, from either batch
        assert said.setdefault(r.user_id, r.reported) == r.reported
