"""Joins, aggregates, windows, sets, functions and streams as the location methods use them, one query for each."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import oracle as o
from .catalogue import exp_matrix, leaves, query, r6, scratch_folder
from .functions import hexgrid, sqlfn
from .operators import matrices, policy, priors, release
from .plans import choose
from .sources import tables
from .streaming import flows

C = o.CHECKINS


@query("op_join_broadcast", "SELECT l.root_id, count(*) AS n FROM checkins c JOIN leaves l USING (leaf) GROUP BY ALL", o.LEAVES, C)
def _(spark, sf):
    return tables.checkins(spark, sf).join(choose.maybe_broadcast(leaves(spark)), "leaf").groupBy("root_id").agg(F.count(F.lit(1)).alias("n"))


@query("op_join_merge", "SELECT count(*) AS n, CAST(sum(c.user_id) AS BIGINT) AS s FROM checkins c JOIN customer u ON u.c_custkey = c.user_id", C)
def _(spark, sf):
    u = tables.load(spark, sf, "customer", ["c_custkey"])
    c = tables.checkins(spark, sf)
    return c.join(u.hint("merge"), c.user_id == u.c_custkey).agg(F.count(F.lit(1)).alias("n"), F.sum("user_id").alias("s"))


@query("op_join_shuffle_hash", "SELECT u.c_mktsegment AS segment, count(*) AS n FROM checkins c JOIN customer u ON u.c_custkey = c.user_id GROUP BY ALL", C)
def _(spark, sf):
    u = tables.load(spark, sf, "customer", ["c_custkey", "c_mktsegment"])
    c = tables.checkins(spark, sf)
    return c.join(u.hint("shuffle_hash"), c.user_id == u.c_custkey).groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("n"))


@query("op_join_salted", "SELECT leaf // 49 AS root_id, count(*) AS n FROM checkins GROUP BY ALL", C)
def _(spark, sf):
    """Hot cells spread over eight salts, the matrix's roots copied to each."""
    c = choose.salted(tables.checkins(spark, sf).withColumn("root_id", hexgrid.ancestor(F.col("leaf"), 2)), "root_id", 8, "event_id")
    roots = leaves(spark).select("root_id").distinct().withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))))
    return c.join(roots, ["root_id", "salt"]).groupBy("root_id").agg(F.count(F.lit(1)).alias("n"))


@query("op_join_theta", "SELECT a.root_id, count(*) AS n FROM leaves a JOIN leaves b ON a.root_id = b.root_id AND a.leaf < b.leaf GROUP BY ALL", o.LEAVES)
def _(spark, sf):
    a, b = leaves(spark).select("root_id", F.col("leaf").alias("i")), leaves(spark).select("root_id", F.col("leaf").alias("j"))
    return a.join(b, "root_id").where("i < j").groupBy("root_id").agg(F.count(F.lit(1)).alias("n"))


@query("op_join_range", "SELECT i, j AS reported FROM (SELECT i, j, sum(z) OVER (PARTITION BY i ORDER BY j ROWS UNBOUNDED PRECEDING) - z AS lo, sum(z) OVER (PARTITION BY i ORDER BY j ROWS UNBOUNDED PRECEDING) AS hi FROM m) WHERE lo <= 0.3 AND 0.3 < hi", o.LEAVES, o.PAIRS, o.MATRIX)
def _(spark, sf):
    row = Window.partitionBy("root_id", "i").orderBy("j").rowsBetween(Window.unboundedPreceding, 0)
    m = exp_matrix(spark).withColumn("hi", F.sum("z").over(row)).withColumn("lo", F.col("hi") - F.col("z"))
    u = leaves(spark).select("root_id", F.col("leaf").alias("i"), F.lit(0.3).alias("u"))
    return u.join(m, ["root_id", "i"]).where("lo <= u and u < hi").select("i", F.col("j").alias("reported"))


@query("op_join_asof", "SELECT r.event_id, max(c.event_id) AS last_id FROM checkins r JOIN checkins c ON c.user_id = r.user_id AND c.ts < r.ts - INTERVAL 1 HOUR GROUP BY ALL", C)
def _(spark, sf):
    """The last check-in of the same user that is over an hour old: union and a running last, no pairs."""
    c = tables.checkins(spark, sf)
    facts = c.select("user_id", F.col("ts").alias("t"), F.lit(1).alias("kind"), F.col("event_id").alias("fact"), F.lit(None).cast("long").alias("event_id"))
    asks = c.select("user_id", (F.col("ts") - F.expr("INTERVAL 1 HOUR")).alias("t"), F.lit(0).alias("kind"), F.lit(None).cast("long").alias("fact"), "event_id")
    w = Window.partitionBy("user_id").orderBy("t", "kind", F.coalesce("fact", F.lit(0).cast("long"))).rowsBetween(Window.unboundedPreceding, 0)
    return facts.unionByName(asks).withColumn("last_id", F.last("fact", ignorenulls=True).over(w)).where("kind = 0 and last_id is not null").select("event_id", "last_id")


@query("op_join_semi_anti", "SELECT (SELECT count(*) FROM leaves WHERE leaf IN (SELECT leaf FROM checkins)) AS visited, (SELECT count(*) FROM leaves WHERE leaf NOT IN (SELECT leaf FROM checkins)) AS never", o.LEAVES, C)
def _(spark, sf):
    c, l = tables.checkins(spark, sf), leaves(spark, 0)
    a = l.join(c, "leaf", "left_semi").agg(F.count(F.lit(1)).alias("visited"))
    return a.crossJoin(l.join(c, "leaf", "left_anti").agg(F.count(F.lit(1)).alias("never")))


@query("op_join_outer", "SELECT leaf, coalesce(a.n, 0) AS d1, coalesce(b.n, 0) AS d2 FROM (SELECT leaf, count(*) AS n FROM checkins WHERE region = 'D1' GROUP BY 1) a FULL JOIN (SELECT leaf, count(*) AS n FROM checkins WHERE region = 'D2' GROUP BY 1) b USING (leaf)", C)
def _(spark, sf):
    n = tables.checkins(spark, sf).groupBy("region", "leaf").agg(F.count(F.lit(1)).alias("n"))
    a, b = n.where("region = 'D1'").select("leaf", F.col("n").alias("d1")), n.where("region = 'D2'").select("leaf", F.col("n").alias("d2"))
    return a.join(b, "leaf", "full").select("leaf", F.coalesce("d1", F.lit(0)).alias("d1"), F.coalesce("d2", F.lit(0)).alias("d2"))


@query("op_join_distance", "SELECT a.leaf, count(*) AS near FROM leaves a JOIN leaves b ON 0.30 * sqrt(CAST((a.q - b.q) * (a.q - b.q) + (a.q - b.q) * (a.r - b.r) + (a.r - b.r) * (a.r - b.r) AS DOUBLE)) <= 0.75 GROUP BY ALL", o.LEAVES)
def _(spark, sf):
    """Cells within a radius: explode the disk of rings and join on cells, then the exact distance."""
    l = leaves(spark, 0)
    offsets = [(q, r) for q in range(-3, 4) for r in range(-3, 4) if max(abs(q), abs(r), abs(q + r)) <= 3]
    a = l.select("leaf", "q", "r", F.explode(F.array(*[F.struct(F.lit(q).alias("dq"), F.lit(r).alias("dr")) for q, r in offsets])).alias("o"))
    a = a.select("leaf", F.col("q").alias("q0"), F.col("r").alias("r0"), (F.col("q") + F.col("o.dq")).alias("q"), (F.col("r") + F.col("o.dr")).alias("r"))
    b = l.select(F.col("leaf").alias("other"), "q", "r")
    return a.join(b, ["q", "r"]).where(hexgrid.euclid(F.col("q"), F.col("r"), F.col("q0"), F.col("r0")) <= 0.75).groupBy("leaf").agg(F.count(F.lit(1)).alias("near"))


@query("op_agg_rollup", "SELECT leaf // 49 AS l2, leaf // 7 AS l1, count(*) AS n FROM checkins GROUP BY ROLLUP (leaf // 49, leaf // 7)", C)
def _(spark, sf):
    c = tables.checkins(spark, sf).select(hexgrid.ancestor(F.col("leaf"), 2).alias("l2"), hexgrid.ancestor(F.col("leaf"), 1).alias("l1"))
    return c.rollup("l2", "l1").agg(F.count(F.lit(1)).alias("n"))


@query("op_agg_cube", "SELECT region, CAST(h // 6 AS BIGINT) AS part, count(*) AS n FROM checkins GROUP BY CUBE (region, h // 6)", C)
def _(spark, sf):
    return tables.checkins(spark, sf).select("region", F.floor(F.col("h") / 6).alias("part")).cube("region", "part").agg(F.count(F.lit(1)).alias("n"))


@query("op_agg_grouping_sets", "SELECT region, h, CAST(grouping(region) * 2 + grouping(h) AS BIGINT) AS g, count(*) AS n FROM checkins GROUP BY GROUPING SETS ((region), (h), ())", C)
def _(spark, sf):
    tables.checkins(spark, sf).createOrReplaceTempView("veilgrid_checkins")
    return spark.sql("SELECT region, h, CAST(grouping_id(region, h) AS BIGINT) AS g, count(*) AS n FROM veilgrid_checkins GROUP BY GROUPING SETS ((region), (h), ())")


@query("op_agg_pivot", 'SELECT h, count(*) FILTER (region = \'D1\') AS "D1", count(*) FILTER (region = \'D2\') AS "D2" FROM checkins GROUP BY ALL', C)
def _(spark, sf):
    return tables.checkins(spark, sf).groupBy("h").pivot("region", ["D1", "D2"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_agg_distinct", "SELECT leaf, count(DISTINCT user_id) AS users, count(DISTINCT h) AS hours FROM checkins GROUP BY ALL", C)
def _(spark, sf):
    return tables.checkins(spark, sf).groupBy("leaf").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("h").alias("hours"))


@query("op_agg_filter_having", "SELECT user_id, count(*) AS n, count(*) FILTER (h >= 22 OR h < 6) AS nights FROM checkins GROUP BY ALL HAVING count(*) >= 50", C)
def _(spark, sf):
    return tables.checkins(spark, sf).groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.count_if((F.col("h") >= 22) | (F.col("h") < 6)).alias("nights")).where("n >= 50")


@query("op_agg_stats", "SELECT region, min(k) AS lo, max(k) AS hi, round(avg(k), 6) AS mean, round(stddev_samp(k), 6) AS sd, round(quantile_cont(k, 0.9), 6) AS p90, arg_max(leaf, event_id) AS last_leaf FROM checkins GROUP BY ALL", C)
def _(spark, sf):
    return tables.checkins(spark, sf).groupBy("region").agg(F.min("k").alias("lo"), F.max("k").alias("hi"), r6(F.avg("k"), "mean"), r6(F.stddev_samp("k"), "sd"), r6(F.percentile("k", 0.9), "p90"), F.max_by("leaf", "event_id").alias("last_leaf"))


@query("op_win_rank", "SELECT leaf, n, rank() OVER w AS rk, dense_rank() OVER w AS dr, CAST(ntile(4) OVER (ORDER BY n DESC, leaf) AS INT) AS quarter, round(percent_rank() OVER w, 6) AS pr FROM (SELECT leaf, count(*) AS n FROM checkins GROUP BY 1) WINDOW w AS (ORDER BY n DESC)", C)
def _(spark, sf):
    """Ranks over cells, of which there are as many as leaves, not check-ins."""
    n = tables.checkins(spark, sf).groupBy("leaf").agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy(F.desc("n"))
    return n.select("leaf", "n", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(Window.orderBy(F.desc("n"), "leaf")).alias("quarter"), r6(F.percent_rank().over(w), "pr"))


@query("op_win_lag_frame", "SELECT event_id, leaf - lag(leaf) OVER w AS move, sum(k) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 4 PRECEDING) AS run FROM checkins WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)".replace("sum(k) OVER", "CAST(sum(k) OVER").replace("4 PRECEDING) AS run", "4 PRECEDING) AS BIGINT) AS run"), C)
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return tables.checkins(spark, sf).select("event_id", (F.col("leaf") - F.lag("leaf").over(w)).alias("move"), F.sum("k").over(w.rowsBetween(-4, 0)).alias("run"))


@query("op_win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS in_a_day FROM checkins", C)
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy(F.unix_seconds("ts")).rangeBetween(-86400, 0)
    return tables.checkins(spark, sf).select("event_id", F.count(F.lit(1)).over(w).alias("in_a_day"))


@query("op_topk", "SELECT leaf, count(*) AS n FROM checkins GROUP BY ALL ORDER BY n DESC, leaf LIMIT 10", C)
def _(spark, sf):
    return tables.checkins(spark, sf).groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "leaf").limit(10)


@query("op_set_ops", "SELECT leaf, 'both' AS kind FROM (SELECT leaf FROM checkins WHERE region = 'D1' INTERSECT SELECT leaf FROM checkins WHERE region = 'D2') UNION ALL SELECT leaf, 'only_d1' FROM (SELECT leaf FROM checkins WHERE region = 'D1' EXCEPT SELECT leaf FROM checkins WHERE region = 'D2')", C)
def _(spark, sf):
    c = tables.checkins(spark, sf)
    a, b = c.where("region = 'D1'").select("leaf"), c.where("region = 'D2'").select("leaf")
    return a.intersect(b).withColumn("kind", F.lit("both")).unionByName(a.subtract(b).withColumn("kind", F.lit("only_d1")))


@query("op_filters", "SELECT event_id FROM checkins WHERE region IN ('D1') AND h BETWEEN 9 AND 16 AND ts >= TIMESTAMP '2024-01-10' AND leaf BETWEEN 49 AND 97", C)
def _(spark, sf):
    from .operators import tree

    return tables.checkins(spark, sf).where(F.col("region").isin("D1") & F.col("h").between(9, 16) & (F.col("ts") >= "2024-01-10") & tree.ancestor_range(F.col("leaf"), 1, 2)).select("event_id")


@query("op_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
def _(spark, sf):
    return tables.load(spark, sf, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("op_string_path", "SELECT leaf, (leaf // 49) % 7 || '.' || (leaf // 7) % 7 || '.' || leaf % 7 AS path FROM leaves", o.LEAVES)
def _(spark, sf):
    text = F.lpad(F.conv(F.col("leaf").cast("string"), 10, 7), 3, "0")
    return leaves(spark, 0).select("leaf", F.concat_ws(".", F.substring(text, 1, 1), F.substring(text, 2, 1), F.substring(text, 3, 1)).alias("path"))


@query("op_date", "SELECT event_id, CAST(hour(ts) AS INT) AS h, CAST(isodow(ts) AS INT) AS dow, CAST(epoch_us(date_trunc('day', ts)) AS BIGINT) AS day_us FROM events")
def _(spark, sf):
    return tables.load(spark, sf, "events", ["event_id", "ts"]).select("event_id", F.hour("ts").alias("h"), (F.pmod(F.dayofweek("ts") + 5, F.lit(7)) + 1).cast("int").alias("dow"), F.unix_micros(F.date_trunc("day", F.col("ts").cast("timestamp"))).alias("day_us"))


@query("op_array", "SELECT i, count(*) AS n, round(max(z), 6) AS top, min(j) AS first FROM m WHERE i < 49 GROUP BY ALL", o.LEAVES, o.PAIRS, o.MATRIX)
def _(spark, sf):
    p = matrices.pack(exp_matrix(spark)).where("i < 49")
    return p.select("i", F.size(F.filter("z", lambda x: x >= 0)).cast("long").alias("n"), r6(F.array_max(F.transform("z", lambda x: x)), "top"), F.element_at(F.array_sort("cols"), 1).alias("first"))


@query("op_map", "SELECT leaf, CAST(count(*) FILTER (region = 'D1') AS BIGINT) AS d1 FROM checkins GROUP BY ALL HAVING count(*) FILTER (region = 'D1') > 0", C)
def _(spark, sf):
    n = tables.checkins(spark, sf).groupBy("leaf", "region").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy("leaf").agg(F.map_from_entries(F.collect_list(F.struct("region", "n"))).alias("m"))
    return m.select("leaf", F.map_filter("m", lambda k, v: k == "D1").alias("m")).where(F.size("m") > 0).select("leaf", F.element_at("m", "D1").alias("d1"))


@query("op_sqlfn", "SELECT a.leaf, a.leaf // 49 AS root, round(0.30 * sqrt(CAST(a.q * a.q + a.q * a.r + a.r * a.r AS DOUBLE)), 6) AS from_centre FROM leaves a", o.LEAVES)
def _(spark, sf):
    sqlfn.register(spark)
    leaves(spark, 0).createOrReplaceTempView("veilgrid_leaves")
    return spark.sql("SELECT leaf, hex_ancestor(leaf, 2) AS root, round(hex_distance_km(q, r, 0, 0), 6) AS from_centre FROM veilgrid_leaves")


@query("op_udtf", "SELECT l.root_id, count(*) AS n FROM leaves l GROUP BY ALL", o.LEAVES)
def _(spark, sf):
    sqlfn.register(spark)
    return spark.sql("SELECT r.id AS root_id, count(*) AS n FROM range(7) r, LATERAL tree_leaves(CAST(r.id AS BIGINT), 2) GROUP BY r.id")


@query("op_hops", "SELECT a.leaf, CAST(abs(a.q) + abs(a.r) + abs(a.q + a.r) - greatest(abs(a.q), abs(a.r), abs(a.q + a.r)) - least(abs(a.q), abs(a.r), abs(a.q + a.r)) AS INT) AS hops FROM leaves a", o.LEAVES)
def _(spark, sf):
    return leaves(spark, 0).select("leaf", hexgrid.hops(F.col("q"), F.col("r"), F.lit(0), F.lit(0)).alias("hops"))


@query("op_udaf", "SELECT i, round(sum(z), 6) AS top FROM (SELECT i, z, row_number() OVER (PARTITION BY i ORDER BY z DESC, j) AS k FROM m) WHERE k <= 3 GROUP BY ALL", o.LEAVES, o.PAIRS, o.MATRIX)
def _(spark, sf):
    return exp_matrix(spark).groupBy("i").agg(r6(sqlfn.top_mass(3)(F.col("z")), "top"))


@query("op_cogroup", "SELECT m.root_id, round(sum(r.p_in * m.z * m.z), 6) AS s FROM m JOIN rooted r ON r.leaf = m.i GROUP BY ALL", o.LEAVES, o.PAIRS, o.MATRIX, C, o.PRIOR)
def _(spark, sf):
    """A root's matrix and its prior meet in one task."""
    import pandas as pd

    from .catalogue import prior
    from .session import ship

    def both(m: pd.DataFrame, p: pd.DataFrame) -> pd.DataFrame:
        w = m["i"].map(p.set_index("leaf")["p_in"])
        return pd.DataFrame({"root_id": m["root_id"].iloc[:1], "s": [round(float((w * m["z"] ** 2).sum()), 6)]})

    ship(spark)
    return exp_matrix(spark).groupBy("root_id").cogroup(prior(spark, sf).groupBy("root_id")).applyInPandas(both, "root_id long, s double")


@query("op_agg_approx", "SELECT count(DISTINCT leaf) AS leaves, true AS near FROM checkins", C)
def _(spark, sf):
    a = tables.checkins(spark, sf).agg(F.count_distinct("leaf").alias("leaves"), F.approx_count_distinct("leaf").alias("about"))
    return a.select("leaves", (F.abs(F.col("about") / F.col("leaves") - 1) < 0.15).alias("near"))


# ---------------------------------------------------------------- streams, run over all there is


def _stream(spark, sf):
    return flows.events(spark, f"{sf}/event[s].parquet")


@query("stream_prior_tumbling", "SELECT CAST(epoch_us(time_bucket(INTERVAL '7 days', ts, TIMESTAMP '1970-01-01')) AS BIGINT) AS start_us, leaf, count(*) AS n FROM checkins GROUP BY ALL", C)
def _(spark, sf):
    out = flows.run_to_end(flows.tumbling_prior(_stream(spark, sf)), spark, scratch_folder(spark), "complete")
    return out.select(F.unix_micros("window_start").alias("start_us"), "leaf", "n")


@query("stream_prior_sliding", "SELECT CAST(epoch_us(time_bucket(INTERVAL '1 day', ts, TIMESTAMP '1970-01-01')) - d * 86400000000 AS BIGINT) AS start_us, leaf, count(*) AS n FROM checkins, (SELECT unnest([0, 1, 2, 3, 4, 5, 6]) AS d) GROUP BY ALL", C)
def _(spark, sf):
    out = flows.run_to_end(flows.sliding_prior(_stream(spark, sf)), spark, scratch_folder(spark), "complete")
    return out.select(F.unix_micros("window_start").alias("start_us"), "leaf", "n")


@query("stream_sessions", "SELECT user_id, CAST(epoch_us(min(ts)) AS BIGINT) AS start_us, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM checkins)) GROUP BY user_id, s", C)
def _(spark, sf):
    out = flows.run_to_end(flows.sessions(_stream(spark, sf)), spark, scratch_folder(spark), "complete")
    return out.select("user_id", F.unix_micros("session_start").alias("start_us"), "n")


@query("stream_dedup", "SELECT event_id, user_id, leaf FROM checkins", C)
def _(spark, sf):
    """Every event twice in the source, once in the result."""
    s = _stream(spark, sf)
    twice = s.select("event_id", "user_id", "ts", "leaf", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy")).drop("copy")
    return flows.run_to_end(flows.deduplicated(twice), spark, scratch_folder(spark)).select("event_id", "user_id", "leaf")


@query("stream_release", f"SELECT d.event_id, coalesce(min(f.j) FILTER (f.hi > d.u), max(f.j)) AS reported FROM (SELECT c.*, {o.hashed('user_id', 'leaf')} AS u FROM checkins c) d JOIN (SELECT *, sum(z) OVER (PARTITION BY i ORDER BY j ROWS UNBOUNDED PRECEDING) AS hi FROM m) f ON f.i = d.leaf GROUP BY ALL", o.LEAVES, o.PAIRS, o.MATRIX, C)
def _(spark, sf):
    return flows.run_to_end(flows.released(_stream(spark, sf), matrices.pack(exp_matrix(spark)), 2, release.uniform_number(F.col("user_id"), F.col("leaf"))), spark, scratch_folder(spark)).select("event_id", "reported")


@query("stream_cooldown")
def _(spark, sf):
    from .session import ship

    ship(spark)
    return flows.run_to_end(flows.cooled_down(_stream(spark, sf)), spark, scratch_folder(spark)).select("user_id", F.unix_micros("ts").alias("ts_us"), "leaf")


@query("stream_join", "SELECT r.event_id AS request_id, c.event_id FROM checkins r JOIN checkins c ON c.user_id = r.user_id AND c.ts <= r.ts AND c.ts >= r.ts - INTERVAL 1 HOUR AND c.event_id < r.event_id", C)
def _(spark, sf):
    return flows.run_to_end(flows.followed(_stream(spark, sf), _stream(spark, sf)), spark, scratch_folder(spark))
