"""Every query with an oracle against DuckDB on the smallest tables, plans, and what has no oracle."""

from __future__ import annotations

import math

import duckdb
import pytest
from pyspark.sql import functions as F

from veilgrid import catalogue, experiments
from veilgrid.functions import hexgrid
from veilgrid.operators import audit, forest, matrices, policy, precision, priors, prune, release, tree
from veilgrid.plans import choose
from veilgrid.sources import tables
from veilgrid.streaming import flows

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6) + 0.0
    return v


@pytest.mark.parametrize("name", sorted(catalogue.ORACLES))
def test_oracle(spark, sf, con, name):
    df = catalogue.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    rel = con.sql(catalogue.ORACLES[name])
    assert sorted(rel.columns) == cols
    at = [rel.columns.index(c) for c in cols]
    assert got == sorted((tuple(plain(r[i]) for i in at) for r in rel.fetchall()), key=repr)


#: Queries over the cells of the tree that have check-ins.
READ_EVENTS = ["hex_nodes", "hex_children", "exp_matrix", "exp_row_sums", "exp_violations", "exp_violations_tight", "exp_max_eps", "edges_full", "edges_graph", "constraint_counts", "constraint_reduction", "flat_forest"]


@pytest.mark.parametrize("name", READ_EVENTS)
def test_cells_come_from_check_ins(spark, sf, tmp_path, name):
    """Spark's tasks read the events, and other events give other rows."""
    whole = catalogue.QUERIES[name](spark, sf)
    assert "events.parquet" in explained(whole)
    spark.read.parquet(f"{sf}/events.parquet").where("event_id < 20").write.parquet(f"{tmp_path}/events.parquet")
    assert sorted(map(tuple, whole.collect())) != sorted(map(tuple, catalogue.QUERIES[name](spark, str(tmp_path)).collect()))


def explained(df) -> str:
    return df._jdf.queryExecution().toString()


def test_plans_stay_in_the_engine(spark, sf):
    for name in ("leaf_prior", "prior_rollup", "exp_matrix", "prune_exp", "reduce_exp", "release_exp", "policy_eval", "assign_leaf_coords"):
        plan = explained(catalogue.QUERIES[name](spark, sf))
        assert "Python" not in plan and "Pandas" not in plan and "ArrowEval" not in plan, name


def test_filters_reach_the_scan(spark, sf):
    plan = explained(tables.load(spark, sf, "events", ["event_id", "user_id", "ts"]).where("user_id = 3"))
    assert "PushedFilters: [IsNotNull(user_id), EqualTo(user_id,3)]" in plan and "props" not in plan.split("== Physical Plan ==")[1]


def test_missing_columns_are_named(spark, sf):
    with pytest.raises(ValueError, match="nothing"):
        tables.load(spark, sf, "events", ["nothing"])


def test_trees_that_break_rules(spark):
    t = tree.hex_tree(spark, height=2)
    bad = t.where("not (level = 0 and parent_id = 3)").unionByName(t.where("level = 1 and node_id = 0"))
    broken = {r.rule: r.n for r in tree.validate(bad).collect()}
    assert broken["balanced"] == 1 and broken["disjoint"] == 1 and broken["one_root"] == 0


def test_points_outside_have_no_leaf(spark):
    df = spark.createDataFrame([(50.0, 8.0), (None, 8.0), hexgrid.ORIGINS["D1"]], "lat double, lon double")
    assert [r.leaf for r in hexgrid.assign_leaf(df).collect()] == [None, None, 0]


def test_request_says_no_more_than_level_and_number():
    assert set(forest.request(2, 3)) == {"privacy_l", "delta"}
    import inspect

    for f in (forest.build, forest.inputs, forest.trace):
        assert not {"user_id", "lat", "lon", "checkins"} & set(inspect.signature(f).parameters)


def test_policy_rules():
    p = policy.parse('{"privacy_l": 3, "precision_l": 0, "prefs": [{"var": "popular", "op": "=", "val": "true"}, {"var": "distance", "op": "<=", "val": "5 miles"}]}')
    assert p.privacy_l == 3 and policy.distance_km(p.prefs[1][2]) == pytest.approx(8.04672)
    for bad in ({"privacy_l": 1, "precision_l": 1}, {"privacy_l": 2, "precision_l": 0, "prefs": [("mood", "=", "good")]}, {"privacy_l": 2, "precision_l": 0, "prefs": [("home", "~", "x")]}):
        with pytest.raises(ValueError):
            policy.Policy(**bad)
    with pytest.raises(ValueError):
        policy.distance_km("far")


def test_compiled_and_array_preferences_agree(spark):
    df = spark.createDataFrame([(True, 1.0, 3.0, "rain"), (False, 9.0, 5.0, "sun")], "home boolean, distance double, traffic double, weather string")
    for pref in [("home", "=", "false"), ("home", "!=", "false"), ("distance", "<=", "5 km"), ("distance", ">", "1 miles"), ("traffic", "<", "4"), ("traffic", ">=", "5"), ("weather", "=", "sun")]:
        one = policy.compile_preference(pref)
        array = F.array(F.struct(*[F.lit(x).alias(n) for n, x in zip(("var", "op", "val"), pref, strict=True)]))
        many = policy.satisfied(array, {c: F.col(c) for c in df.columns})
        assert df.where(one != many).count() == 0


def test_pruning_all_mass(spark):
    m = spark.createDataFrame([(0, 0, 0, 0.0), (0, 0, 1, 0.0), (0, 0, 2, 1.0), (0, 1, 0, 0.5), (0, 1, 1, 0.5), (0, 1, 2, 0.0), (0, 2, 0, 0.2), (0, 2, 1, 0.3), (0, 2, 2, 0.5)], "root_id long, i long, j long, z double")
    s = spark.createDataFrame([(0, 2)], "root_id long, leaf long")
    assert sorted(tuple(r) for r in prune.prune(m, s, "uniform").collect()) == [(0, 0, 0, 0.5), (0, 0, 1, 0.5), (0, 1, 0, 0.5), (0, 1, 1, 0.5)]
    with pytest.raises(Exception, match="all of a row"):
        prune.prune(m, s).collect()


def test_reduction_of_identity_and_zero_priors(spark):
    nodes = tree.leaves_under(tree.hex_tree(spark), 2).where("root_id = 0")
    p = nodes.select("root_id", "leaf").withColumn("p_in", F.when(F.col("leaf") < 7, 0.0).otherwise(1.0))
    out = precision.reduce(matrices.identity(nodes), p, 1)
    assert out.where("abs(z - if(i = j, 1.0, 0.0)) > 1e-12").count() == 0
    assert precision.reduce(matrices.identity(nodes), p, 1, zero="drop").select("i").distinct().count() == 6


def test_fused_release_equals_the_literal_path(spark, sf):
    """Prune, reduce, pick the row of the ancestor and sample, against the fused form."""
    t = tree.hex_tree(spark)
    nodes = tree.leaves_under(t, 2)
    m = matrices.exponential(nodes, 15.0)
    p = priors.in_root(priors.leaf_prior(tables.checkins(spark, sf), tree.leaves_under(t, 0).select("leaf")), 2)
    gone = spark.createDataFrame([(1, leaf) for leaf in (0, 3, 9, 20)], "user_id long, leaf long")
    u = release.uniform_number(F.col("event_id"), F.col("user_id"))
    for level in (0, 1):
        requests = spark.range(49).select(F.lit(1).cast("long").alias("user_id"), F.col("id").alias("event_id"), F.col("id").alias("leaf"), F.lit(2).alias("privacy_l"), F.lit(level).alias("precision_l"))
        fused = {r.event_id: r.reported for r in release.obfuscate(requests, matrices.pack(m), p.select("leaf", "p"), gone, u).collect()}
        cut = prune.prune(m.where("root_id = 0"), gone.select(F.lit(0).cast("long").alias("root_id"), "leaf"))
        low = precision.reduce(cut, p, level) if level else cut
        rows = {r.i: (r.cols, r.cdf) for r in matrices.pack(low).collect()}
        numbers = {r.event_id: r.u for r in requests.select("event_id", u.alias("u")).collect()}
        place = {r.leaf: (r.q, r.r) for r in nodes.where("root_id = 0").collect()}
        left = [x for x in range(49) if x not in (0, 3, 9, 20)]
        norm = lambda a, b: (place[a][0] - place[b][0]) ** 2 + (place[a][0] - place[b][0]) * (place[a][1] - place[b][1]) + (place[a][1] - place[b][1]) ** 2  # noqa: E731, B023
        for e in range(49):
            origin = e if e in left else min(left, key=lambda x: (norm(x, e), x))  # noqa: B023
            cols, cdf = rows[origin // 7**level]
            at = sum(c <= numbers[e] for c in cdf)
            assert fused[e] == cols[min(at, len(cols) - 1)], (level, e)


def test_release_of_a_pruned_origin_and_range(spark):
    m = matrices.pack(matrices.exponential(tree.leaves_under(tree.hex_tree(spark), 1).where("root_id = 0"), 5.0))
    prior = spark.range(7).select(F.col("id").alias("leaf"), F.lit(1 / 7).alias("p"))
    r = spark.createDataFrame([(1, 0, 1, 0), (2, 0, 1, 0)], "user_id long, leaf long, privacy_l int, precision_l int")
    gone = spark.createDataFrame([(1, x) for x in range(7)] + [(2, 0)], "user_id long, leaf long")
    u = release.uniform_number(F.col("user_id"))
    out = {x.user_id: x.reported for x in release.obfuscate(r, m, prior, gone, u).collect()}
    assert out[1] is None and out[2] in range(1, 7)
    out = {x.user_id: x.reported for x in release.obfuscate(r, m, prior, gone, u, "keep_row").collect()}
    assert out[2] in range(1, 7)
    with pytest.raises(Exception, match="origin is pruned"):
        release.obfuscate(r, m, prior, gone, u, "error").collect()


def test_sampled_cells_follow_their_row(spark):
    row = matrices.pack(matrices.exponential(tree.leaves_under(tree.hex_tree(spark), 1).where("root_id = 0"), 5.0)).where("i = 0")
    drawn = spark.range(20000).crossJoin(row).withColumn("u", F.rand(7)).select(release.pick(F.col("cols"), F.col("cdf"), F.col("u")).alias("r")).groupBy("r").count()
    counts = {r.r: r["count"] for r in drawn.collect()}
    z = dict(zip(row.first().cols, row.first().z, strict=True))
    chi = sum((counts.get(k, 0) - 20000 * p) ** 2 / (20000 * p) for k, p in z.items())
    assert chi < 22.5  # 6 degrees of freedom, one in a thousand


def test_late_and_repeated_events(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:00", 5), (1, "2024-01-01 00:00:00", 5), (2, "2024-01-01 00:10:00", 5), (3, "2024-01-09 00:00:00", 6)]
    df = spark.createDataFrame(rows, "event_id long, t string, leaf long").select("event_id", F.to_timestamp("t").alias("ts"), "leaf")
    df.coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(df.schema).parquet(f"{tmp_path}/in")
    once = flows.run_to_end(flows.deduplicated(stream), spark, f"{tmp_path}/a")
    assert once.count() == 3
    # Another run of the same query goes on from its checkpoint and adds nothing.
    assert flows.run_to_end(flows.deduplicated(stream), spark, f"{tmp_path}/a").count() == 3
    late = spark.createDataFrame([(4, "2024-01-01 00:20:00", 5)], "event_id long, t string, leaf long").select("event_id", F.to_timestamp("t").alias("ts"), "leaf")
    late.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    assert flows.run_to_end(flows.deduplicated(stream), spark, f"{tmp_path}/a").count() == 3


def test_bad_lines_are_kept_apart(spark, tmp_path):
    (tmp_path / "c.csv").write_text("user_id,ts,lat,lon,location_id\n1,2024-01-01T00:00:00,37.7,-122.4,a\nx,2024-01-01T00:00:00,37.7,-122.4,b\n")
    good, bad = tables.import_checkins(spark, str(tmp_path / "c.csv"))
    assert good.count() == 1 and bad.count() == 1


def test_choices(spark):
    assert choose.audit_way(49) == "sql" and choose.audit_way(343) == "task" and choose.solve_way(343) == "task" and choose.solve_way(1000) == "columns"
    joined = spark.range(10).join(choose.maybe_broadcast(spark.range(10)), "id")
    assert "BroadcastHashJoin" in explained(joined)
    assert "BroadcastHint" not in explained(spark.range(10).join(choose.maybe_broadcast(spark.range(100), rows=50), "id"))


def test_forest_store_prunes_by_bucket(spark, sf, tmp_path):
    nodes, p, targets = experiments.setup(spark, sf, roots=[0, 1])
    made = forest.build(nodes, p, targets, experiments.settings(spark, delta=[0], eps=[15.0]))
    forest.store(made, f"{tmp_path}/f", 2, buckets=4)
    back = spark.read.parquet(f"{tmp_path}/f").where("privacy_l = 2 and root_bucket = 1")
    assert back.select("root_id").distinct().count() == 1 and "PartitionFilters: [isnotnull" in explained(back)


def test_robust_less_broken_than_base_in_sql_audit(spark, sf):
    out = {(r.root_id, r.delta): r.violated for r in catalogue.flagship(spark, sf).collect()}
    assert all(out[k, 2] <= out[k, 0] for k in range(7)) and sum(out[k, 0] for k in range(7)) > 0


def test_experiments_shrunk(spark, sf):
    c = experiments.convergence(spark, sf, deltas=(2,), runs=2, iters=3).collect()
    assert {r.run for r in c} == {0, 1} and len(c) == 8
    t = {r.approx: r for r in experiments.time_and_loss(spark, sf, deltas=(1,), iters=1).collect()}
    assert t["graph"].loss > 0 and t["none"].loss > 0
    assert audit.TOLERANCE == 1e-6


def test_metric_matrix_of_all_vectors(spark, sf, con, monkeypatch):
    """Every vector has its row, whatever the blocks."""
    import numpy as np

    rows = con.sql("SELECT label, vec_id, embedding FROM embeddings").fetchall()
    want = {}
    for label in {r[0] for r in rows}:
        mine = [r for r in rows if r[0] == label]
        e = np.array([r[2] for r in mine], dtype=np.float32).astype(float)
        k = np.exp(-np.sqrt(((e[:, None] - e[None]) ** 2).sum(axis=2)))
        want |= {(label, r[1]): t for r, t in zip(mine, (k / k.sum(axis=1, keepdims=True)).max(axis=1), strict=True)}
    assert len(want) == len(rows) > 200
    for block in (256, 7):
        monkeypatch.setattr(matrices, "BLOCK", block, raising=False)
        got = {(r.root_id, r.i): r.top for r in catalogue.QUERIES["embedding_metric_matrix"](spark, sf).collect()}
        assert set(got) == set(want) and all(got[k] == pytest.approx(want[k], abs=1e-6) for k in want)


def test_every_checkin_is_released(spark, sf):
    """Also those of users without a policy and of both widest ranges, as requests one by one would be."""
    got = {r.event_id: r for r in catalogue.QUERIES["release_policies"](spark, sf).collect()}
    visits = {r.event_id: r for r in tables.checkins(spark, sf).collect()}
    assert set(got) == set(visits)
    asked = {r.user_id: (r.privacy_l, r.precision_l) for r in tables.policies(spark, sf).collect()}
    kinds = {asked.get(r.user_id, (2, 0)) for r in visits.values()}
    assert {(2, 0), (3, 0), (3, 1)} <= kinds
    for r in got.values():
        privacy, precision = asked.get(r.user_id, (2, 0))
        assert r.level == precision
        if r.reported is not None:
            assert r.reported * 7**precision // 7**privacy == visits[r.event_id].leaf // 7**privacy
    gone = catalogue.failing(spark, sf).select("user_id", "leaf").cache()
    u = release.uniform_number(F.col("event_id"), F.col("user_id"))
    wide = spark.createDataFrame([(v.event_id, v.user_id, v.leaf, *asked[v.user_id]) for v in visits.values() if asked.get(v.user_id, (2, 0))[0] == 3][:40], "event_id long, user_id long, leaf long, privacy_l int, precision_l int")
    single = release.obfuscate(wide, matrices.pack(matrices.exponential(catalogue.leaves(spark, 3), catalogue.EPS)), catalogue.prior(spark, sf).select("leaf", "p"), gone, u).collect()
    assert len(single) == 40 and all(got[r.event_id].reported == r.reported for r in single)
    lone = [v for v in visits.values() if v.user_id not in asked]
    assert all(got[v.event_id].reported is not None for v in lone)
