"""Queries for the driver, by key, with the SQL that must give the same rows. Doubles are rounded to 6 digits on both sides."""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import experiments
from . import oracle as o
from .functions import hexgrid, sqlfn
from .operators import audit, constraints, cost, forest, lp, matrices, policy, precision, priors, prune, release, robust, tree
from .plans import choose
from .session import map_groups
from .sources import tables
from .streaming import flows

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
EPS = o.EPS


def query(name: str, select: str | None = None, *ctes: str):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if select is not None:
            ORACLES[name] = o.sql(select, *ctes)
        return f

    return add


def r6(c, name: str):
    return F.round(F.col(c) if isinstance(c, str) else c, 6).alias(name)


# ---------------------------------------------------------------- shared inputs


def leaves(spark: SparkSession, level: int = 2) -> DataFrame:
    return tree.leaves_under(tree.hex_tree(spark), level)


def seen_tree(spark: SparkSession, sf: str) -> DataFrame:
    """The nodes of the tree that have check-ins."""
    return tree.over_leaves(tables.checkins(spark, sf))


def prior(spark: SparkSession, sf: str, level: int = 2) -> DataFrame:
    d1 = tables.checkins(spark, sf).where(F.col("region") == "D1")
    return priors.in_root(priors.leaf_prior(d1, leaves(spark, 0).select("leaf")), level)


def exp_matrix(spark: SparkSession) -> DataFrame:
    return matrices.exponential(leaves(spark), EPS)


def seen(spark: SparkSession, sf: str, level: int = 2) -> DataFrame:
    """The leaves that have check-ins, under their roots of a level."""
    return tree.leaves_under(seen_tree(spark, sf), level)


def seen_matrix(spark: SparkSession, sf: str) -> DataFrame:
    return matrices.exponential(seen(spark, sf), EPS)


def distances(spark: SparkSession) -> DataFrame:
    return cost.pair_distance(leaves(spark))


def gone(spark: SparkSession) -> DataFrame:
    return prune.draws(leaves(spark), 1, [6]).select("root_id", "leaf")


def scratch_folder(spark: SparkSession) -> str:
    """Where streams keep state and results: the shared folder where the session names one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        import uuid

        return f"{base.rstrip('/')}/veilgrid-stream-{uuid.uuid4().hex}"
    return tempfile.mkdtemp(prefix="veilgrid-stream-")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Robust matrices (up to 2 cells may go) of the seven subtrees, pruned of six cells each and audited, beside those without reserve."""
    nodes, p, targets = experiments.setup(spark, sf_dir)
    made = forest.build(nodes, p, targets, experiments.settings(spark, delta=[0, 2], eps=[EPS]), iters=4)
    out = None
    for delta in (0, 2):
        z = prune.prune(made.where(F.col("delta") == delta).select("root_id", "i", "j", "z"), gone(spark), "uniform")
        part = audit.violations(z, distances(spark), EPS).select("root_id", F.lit(delta).alias("delta"), "checked", "violated")
        out = part if out is None else out.unionByName(part)
    return out


# ---------------------------------------------------------------- tree and geometry

_NODES = f"""nodes AS (SELECT 0 AS level, leaf AS node_id, leaf // 7 AS parent_id, leaf AS at FROM leaves UNION ALL SELECT 1, range, range // 7, range * 7 FROM range(49)
 UNION ALL SELECT 2, range, range // 7, range * 49 FROM range(7) UNION ALL SELECT 3, 0, NULL, 0)"""


_SEEN_NODES = """nodes AS (SELECT DISTINCT CAST(lv AS INT) AS level, leaf // CAST(power(7, lv) AS BIGINT) AS node_id FROM checkins, (SELECT unnest([0, 1, 2, 3]) AS lv) WHERE leaf IS NOT NULL)"""


@query("hex_nodes", "SELECT n.level, n.node_id, CASE WHEN n.level < 3 THEN n.node_id // 7 END AS parent_id, CAST(l.q AS INT) AS q, CAST(l.r AS INT) AS r, round(l.x_km, 6) AS x_km, round(l.y_km, 6) AS y_km, round(l.lat, 6) AS lat, round(l.lon, 6) AS lon FROM nodes n JOIN geo l ON l.leaf = n.node_id * CAST(power(7, n.level) AS BIGINT)", o.CHECKINS, o.LEAVES, o.GEO, _SEEN_NODES)
def _(spark, sf):
    """Every node that has check-ins, with its place."""
    return seen_tree(spark, sf).select("level", "node_id", "parent_id", "q", "r", r6("x_km", "x_km"), r6("y_km", "y_km"), r6("lat", "lat"), r6("lon", "lon"))


@query("hex_tree_valid", "SELECT * FROM (VALUES ('one_root', 0::BIGINT), ('parent_there', 0), ('disjoint', 0), ('balanced', 0), ('root_on_top', 0)) t(rule, n)")
def _(spark, sf):
    return tree.validate(tree.hex_tree(spark))


@query("square_tree_nodes", "SELECT level, count(*) AS nodes, round(sum(x_km), 6) AS x_sum, round(max(y_km), 6) AS y_max FROM (SELECT l AS level, 0.30 * (x * power(3, l) + (power(3, l) - 1) / 2) AS x_km, 0.30 * (y * power(3, l) + (power(3, l) - 1) / 2) AS y_km FROM (SELECT unnest([0, 1, 2, 3]) AS l) s, range(27) a(x), range(27) b(y) WHERE x < power(3, 3 - l) AND y < power(3, 3 - l)) GROUP BY level")
def _(spark, sf):
    return tree.square_tree(spark).groupBy("level").agg(F.count(F.lit(1)).alias("nodes"), r6(F.sum("x_km"), "x_sum"), r6(F.max("y_km"), "y_max"))


@query("hex_children", "SELECT node_id FROM nodes WHERE level = 1 AND node_id // 7 = 2", o.CHECKINS, _SEEN_NODES)
def _(spark, sf):
    return tree.children(seen_tree(spark, sf), 2, 2).select("node_id")


@query("hex_subtree_leaves", "SELECT leaf // 49 AS root_id, count(*) AS n, min(leaf) AS first, max(leaf) AS last FROM leaves GROUP BY ALL", o.LEAVES)
def _(spark, sf):
    return leaves(spark).groupBy("root_id").agg(F.count(F.lit(1)).alias("n"), F.min("leaf").alias("first"), F.max("leaf").alias("last"))


@query("hex_subtree_nodes", "SELECT level, node_id FROM nodes WHERE (level = 2 AND node_id = 3) OR (level = 1 AND node_id BETWEEN 21 AND 27) OR (level = 0 AND node_id BETWEEN 147 AND 195)", o.LEAVES, _NODES)
def _(spark, sf):
    return tree.subtree(tree.hex_tree(spark), 2, 3).select("level", "node_id")


@query("nation_tree", "SELECT CAST(level AS INT) AS level, node_id, parent_id FROM (SELECT 2 AS level, -1::BIGINT AS node_id, NULL::BIGINT AS parent_id UNION ALL SELECT 1, -2 - r_regionkey, -1 FROM region UNION ALL SELECT 0, n_nationkey, -2 - n_regionkey FROM nation)")
def _(spark, sf):
    edges = tables.load(spark, sf, "nation").select(F.col("n_nationkey").cast("long").alias("node_id"), (-2 - F.col("n_regionkey")).cast("long").alias("parent_id"))
    edges = edges.unionByName(tables.load(spark, sf, "region").select((-2 - F.col("r_regionkey")).cast("long").alias("node_id"), F.lit(-1).cast("long").alias("parent_id")))
    return tree.from_edges(edges.unionByName(spark.range(1).select(F.lit(-1).cast("long").alias("node_id"), F.lit(None).cast("long").alias("parent_id")))).select("level", "node_id", "parent_id")


@query("assign_leaf_coords", "SELECT region, leaf AS expected, leaf AS leaf, count(*) AS n FROM checkins GROUP BY ALL", o.CHECKINS)
def _(spark, sf):
    """Coordinates a little off each check-in's centre come back to its leaf."""
    off = (F.col("event_id") % 7 - 3) * 0.0002
    c = tables.checkins(spark, sf, coordinates=True).withColumns({"lat": F.col("lat") + off, "lon": F.col("lon") - off}).withColumnRenamed("leaf", "expected")
    origin = tuple(F.when(F.col("region") == "D1", hexgrid.ORIGINS["D1"][i]).otherwise(hexgrid.ORIGINS["D2"][i]) for i in (0, 1))
    return hexgrid.assign_leaf(c, origin=origin).groupBy("region", "expected", "leaf").agg(F.count(F.lit(1)).alias("n"))


# ---------------------------------------------------------------- check-ins, priors, targets


@query("checkins_view", "SELECT event_id, user_id, h, k, leaf, region FROM checkins", o.CHECKINS)
def _(spark, sf):
    return tables.checkins(spark, sf).select("event_id", "user_id", "h", "k", "leaf", "region")


@query("leaf_prior", "SELECT leaf, n, round(p, 6) AS p, round(p_in, 6) AS p_in FROM rooted", o.LEAVES, o.CHECKINS, o.PRIOR)
def _(spark, sf):
    return prior(spark, sf).select("leaf", "n", r6("p", "p"), r6("p_in", "p_in"))


@query("prior_rollup", "SELECT CAST(lv AS INT) AS level, leaf // CAST(power(7, lv) AS BIGINT) AS node_id, CAST(sum(n) AS BIGINT) AS n, round(sum(p), 6) AS p FROM prior, (SELECT unnest([0, 1, 2, 3]) AS lv) GROUP BY ALL", o.LEAVES, o.CHECKINS, o.PRIOR)
def _(spark, sf):
    return priors.rollup_prior(prior(spark, sf)).select("level", "node_id", "n", r6("p", "p"))


@query("prior_smoothed", "SELECT leaf, round((n + 0.5) / sum(n + 0.5) OVER (), 6) AS p FROM prior", o.LEAVES, o.CHECKINS, o.PRIOR)
def _(spark, sf):
    d1 = tables.checkins(spark, sf).where(F.col("region") == "D1")
    return priors.leaf_prior(d1, leaves(spark, 0).select("leaf"), smoothing=0.5).select("leaf", r6("p", "p"))


@query("prior_by_region", "SELECT g.region, l.leaf, coalesce(c.n, 0) AS n, round(coalesce(c.n, 0) / sum(coalesce(c.n, 0)) OVER (PARTITION BY g.region), 6) AS p FROM leaves l CROSS JOIN (SELECT DISTINCT region FROM checkins) g LEFT JOIN (SELECT region, leaf, count(*) AS n FROM checkins GROUP BY ALL) c ON c.leaf = l.leaf AND c.region = g.region", o.LEAVES, o.CHECKINS)
def _(spark, sf):
    return priors.leaf_prior(tables.checkins(spark, sf), leaves(spark, 0).select("leaf"), by=["region"]).select("region", "leaf", "n", r6("p", "p"))


@query("pair_distance_euclid", "SELECT root_id, i, j, round(d_km, 6) AS d_km FROM pairs", o.LEAVES, o.PAIRS)
def _(spark, sf):
    return distances(spark).select("root_id", "i", "j", r6("d_km", "d_km"))


@query("pair_distance_haversine", f"SELECT a.root_id, a.leaf AS i, b.leaf AS j, round({2 * hexgrid.EARTH_KM} * asin(sqrt(power(sin(radians(b.lat - a.lat) / 2), 2) + cos(radians(a.lat)) * cos(radians(b.lat)) * power(sin(radians(b.lon - a.lon) / 2), 2))), 6) AS d_km FROM geo a JOIN geo b USING (root_id)", o.LEAVES, o.GEO)
def _(spark, sf):
    return cost.pair_distance(leaves(spark), "haversine").select("root_id", "i", "j", r6("d_km", "d_km"))


@query("utility_triples", "SELECT a.leaf AS i, b.leaf AS j, a.target, round(abs(a.d_km - b.d_km), 6) AS u FROM td a JOIN td b ON a.root_id = b.root_id AND a.target = b.target WHERE a.root_id = 0", o.LEAVES, o.TARGETS, o.TARGET_DISTANCE)
def _(spark, sf):
    d = cost.target_distance(leaves(spark).where("root_id = 0"), tables.sampled_targets(spark))
    a, b = d.select("target", F.col("leaf").alias("i"), F.col("d_km").alias("di")), d.select("target", F.col("leaf").alias("j"), F.col("d_km").alias("dj"))
    return a.join(b, "target").select("i", "j", "target", r6(cost.utility(F.col("di"), F.col("dj")), "u"))


@query("utility_mean", "SELECT a.root_id, a.leaf AS i, b.leaf AS j, round(avg(abs(a.d_km - b.d_km)), 6) AS u FROM td a JOIN td b ON a.root_id = b.root_id AND a.target = b.target GROUP BY ALL", o.LEAVES, o.TARGETS, o.TARGET_DISTANCE)
def _(spark, sf):
    return cost.mean_utility(leaves(spark), tables.sampled_targets(spark)).select("root_id", "i", "j", r6("u", "u"))


_SUPPLIERS = "SELECT CAST((l_suppkey * 19 + 5) % 343 AS BIGINT) AS node_id, round(sum(l_quantity) / (SELECT sum(l_quantity) FROM {0}), 6) AS w FROM {0} GROUP BY 1"


@query("targets_supplier", _SUPPLIERS.format("lineitem"))
def _(spark, sf):
    return tables.supplier_targets(spark, sf).select("node_id", r6("w", "w"))


@query("targets_since", _SUPPLIERS.format("late"), "late AS (SELECT l.* FROM lineitem l WHERE l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_orderdate >= TIMESTAMP '1997-01-01'))")
def _(spark, sf):
    return tables.supplier_targets(spark, sf, since="1997-01-01").select("node_id", r6("w", "w"))


@query("targets_sampled49", "SELECT target AS node_id, round(w, 6) AS w FROM targets", o.LEAVES, o.TARGETS)
def _(spark, sf):
    return tables.sampled_targets(spark).select("node_id", r6("w", "w"))


_COSTED = (o.LEAVES, o.CHECKINS, o.PRIOR, o.TARGETS, o.TARGET_DISTANCE, o.COST)


@query("cost_matrix", "SELECT root_id, i, j, round(c, 6) AS c FROM cost", *_COSTED)
def _(spark, sf):
    return cost.cost_matrix(leaves(spark), prior(spark, sf), tables.sampled_targets(spark)).select("root_id", "i", "j", r6("c", "c"))


def _globe(a: str, b: str) -> str:
    return f"{2 * hexgrid.EARTH_KM} * asin(sqrt(power(sin(radians({b}.lat - {a}.lat) / 2), 2) + cos(radians({a}.lat)) * cos(radians({b}.lat)) * power(sin(radians({b}.lon - {a}.lon) / 2), 2)))"


_GLOBE = f"td AS (SELECT l.root_id, l.leaf, t.target, t.w, {_globe('l', 'g')} AS d_km FROM geo l CROSS JOIN targets t JOIN geo g ON g.leaf = t.target)"


@query("cost_matrix_haversine", "SELECT root_id, i, j, round(c, 6) AS c FROM cost", o.LEAVES, o.GEO, o.CHECKINS, o.PRIOR, o.TARGETS, _GLOBE, o.COST)
def _(spark, sf):
    return cost.cost_matrix(leaves(spark), prior(spark, sf), tables.sampled_targets(spark), "haversine").select("root_id", "i", "j", r6("c", "c"))


@query("loss_haversine", "SELECT m.root_id, round(sum(m.z * c.c), 6) AS loss FROM m JOIN cost c USING (root_id, i, j) GROUP BY ALL", o.LEAVES, o.PAIRS, o.MATRIX, o.GEO, o.CHECKINS, o.PRIOR, o.TARGETS, _GLOBE, o.COST)
def _(spark, sf):
    """Quality loss in kilometres on the globe, as it is reported."""
    return cost.quality_loss(exp_matrix(spark), cost.cost_matrix(leaves(spark), prior(spark, sf), tables.sampled_targets(spark), "haversine")).select("root_id", r6("loss", "loss"))


@query("targets_demand_cost", "SELECT root_id, i, j, round(c, 6) AS c FROM cost", o.LEAVES, o.CHECKINS, o.PRIOR, "demand AS (SELECT l_suppkey, sum(l_quantity) AS quantity FROM lineitem GROUP BY ALL), targets AS (SELECT CAST((s_suppkey * 19 + 5) % 343 AS BIGINT) AS target, sum(quantity) / (SELECT sum(quantity) FROM demand) AS w FROM supplier JOIN demand ON s_suppkey = l_suppkey GROUP BY ALL)", o.TARGET_DISTANCE, o.COST)
def _(spark, sf):
    """The cost matrix over demand: suppliers' cells, weighed by what is ordered from them."""
    return cost.cost_matrix(leaves(spark), prior(spark, sf), tables.supplier_targets(spark, sf)).select("root_id", "i", "j", r6("c", "c"))


@query("popular_hours", "SELECT leaf, h, n, n >= middle AS popular_hour FROM (SELECT *, median(n) OVER (PARTITION BY leaf) AS middle FROM (SELECT leaf, h, count(*) AS n FROM checkins GROUP BY ALL))", o.CHECKINS)
def _(spark, sf):
    return policy.popular_hours(tables.checkins(spark, sf))


# ---------------------------------------------------------------- the closed-form matrix and its audits

_M = (o.LEAVES, o.PAIRS, o.MATRIX)
_SEEN_M = (o.CHECKINS, o.SEEN, o.PAIRS, o.MATRIX)


@query("exp_matrix", "SELECT root_id, i, j, round(z, 6) AS z FROM m", *_SEEN_M)
def _(spark, sf):
    """The matrix over the cells that have check-ins."""
    return seen_matrix(spark, sf).select("root_id", "i", "j", r6("z", "z"))


@query("exp_row_sums", "SELECT root_id, i, round(sum(z), 6) AS total FROM m GROUP BY ALL", *_SEEN_M)
def _(spark, sf):
    return audit.row_sums(seen_matrix(spark, sf)).select("root_id", "i", r6("total", "total"))


_VIOLATED = "SELECT a.root_id, count(*) AS checked, count(*) FILTER (a.z > exp({eps} * a2.d_km) * b.z * (1 + 1e-6)) AS violated FROM {m} a JOIN {m} b ON a.root_id = b.root_id AND a.j = b.j AND a.i <> b.i JOIN pairs a2 ON a2.i = a.i AND a2.j = b.i GROUP BY ALL"


@query("exp_violations", _VIOLATED.format(eps=EPS, m="m"), *_SEEN_M)
def _(spark, sf):
    return audit.violations(seen_matrix(spark, sf), cost.pair_distance(seen(spark, sf)), EPS)


@query("exp_violations_tight", _VIOLATED.format(eps=EPS / 3, m="m"), *_SEEN_M)
def _(spark, sf):
    """Under a third of the budget the same matrix does break constraints."""
    return audit.violations(seen_matrix(spark, sf), cost.pair_distance(seen(spark, sf)), EPS / 3)


_POST = "post AS (SELECT m.root_id, m.i, m.j AS l, r.p_in, m.z * r.p_in / nullif(sum(m.z * r.p_in) OVER (PARTITION BY m.root_id, m.j), 0) AS post FROM m JOIN rooted r ON r.leaf = m.i)"


@query("exp_posterior", "SELECT root_id, i, l, round(post, 6) AS post FROM post", *_M, o.CHECKINS, o.PRIOR, _POST)
def _(spark, sf):
    return audit.posterior(exp_matrix(spark), prior(spark, sf)).select("root_id", "i", "l", r6("post", "post"))


@query("exp_posterior_violations", f"SELECT a.root_id, count(*) AS checked, count(*) FILTER (a.post * b.p_in > exp({EPS} * d.d_km) * b.post * a.p_in * (1 + 1e-6)) AS violated FROM post a JOIN post b ON a.root_id = b.root_id AND a.l = b.l AND a.i <> b.i JOIN pairs d ON d.i = a.i AND d.j = b.i WHERE a.p_in > 0 AND b.p_in > 0 GROUP BY ALL", *_M, o.CHECKINS, o.PRIOR, _POST)
def _(spark, sf):
    return audit.posterior_violations(exp_matrix(spark), prior(spark, sf), distances(spark), EPS)


@query("exp_quality_loss", "SELECT m.root_id, round(sum(m.z * c.c), 6) AS loss FROM m JOIN cost c ON c.i = m.i AND c.j = m.j GROUP BY ALL", *_COSTED, o.PAIRS, o.MATRIX)
def _(spark, sf):
    return cost.quality_loss(exp_matrix(spark), cost.cost_matrix(leaves(spark), prior(spark, sf), tables.sampled_targets(spark))).select("root_id", r6("loss", "loss"))


@query("exp_loss_by_target", "SELECT m.root_id, a.target, round(sum(r.p_in * m.z * abs(a.d_km - b.d_km)), 6) AS loss FROM m JOIN rooted r ON r.leaf = m.i JOIN td a ON a.leaf = m.i JOIN td b ON b.leaf = m.j AND b.target = a.target GROUP BY ALL", o.LEAVES, o.CHECKINS, o.PRIOR, o.TARGETS, o.TARGET_DISTANCE, o.PAIRS, o.MATRIX)
def _(spark, sf):
    return cost.quality_loss_by_target(exp_matrix(spark), leaves(spark), prior(spark, sf), tables.sampled_targets(spark)).select("root_id", "target", r6("loss", "loss"))


@query("exp_max_eps", "SELECT a.root_id, round(max(ln(a.z / b.z) / d.d_km), 6) AS eps_max FROM m a JOIN m b ON a.root_id = b.root_id AND a.j = b.j AND a.i <> b.i JOIN pairs d ON d.i = a.i AND d.j = b.i GROUP BY ALL", *_SEEN_M)
def _(spark, sf):
    return audit.max_eps(seen_matrix(spark, sf), cost.pair_distance(seen(spark, sf))).select("root_id", r6("eps_max", "eps_max"))


_ADV = ("e AS (SELECT m.root_id, m.j AS l, d.j AS guess, sum(r.p_in * m.z * d.d_km) AS err FROM m JOIN rooted r ON r.leaf = m.i JOIN pairs d ON d.i = m.i GROUP BY ALL)", "b AS (SELECT d.root_id, d.j AS guess, sum(r.p_in * d.d_km) AS err FROM pairs d JOIN rooted r ON r.leaf = d.i GROUP BY ALL)")


@query("exp_adversary_error", "SELECT root_id, round(error_prior, 6) AS error_prior, round(error_post, 6) AS error_post FROM (SELECT root_id, min(err) AS error_prior FROM b GROUP BY 1) JOIN (SELECT root_id, sum(err) AS error_post FROM (SELECT root_id, l, min(err) AS err FROM e GROUP BY ALL) GROUP BY 1) USING (root_id)", *_M, o.CHECKINS, o.PRIOR, *_ADV)
def _(spark, sf):
    return audit.adversary(exp_matrix(spark), prior(spark, sf), distances(spark)).select("root_id", r6("error_prior", "error_prior"), r6("error_post", "error_post"))


@query("uniform_identity_loss", "SELECT a.root_id, round(avg_loss, 6) AS uniform_loss, 0.0::DOUBLE AS identity_loss FROM (SELECT root_id, sum(c) / 49 AS avg_loss FROM cost GROUP BY 1) a", *_COSTED)
def _(spark, sf):
    c = cost.cost_matrix(leaves(spark), prior(spark, sf), tables.sampled_targets(spark))
    a = cost.quality_loss(matrices.uniform(leaves(spark)), c).select("root_id", r6("loss", "uniform_loss"))
    return a.join(cost.quality_loss(matrices.identity(leaves(spark)), c).select("root_id", r6("loss", "identity_loss")), "root_id")


@query("packed_round_trip", "SELECT root_id, count(*) AS n, round(sum(z * j), 4) AS s FROM m GROUP BY ALL", *_M)
def _(spark, sf):
    return matrices.unpack(matrices.pack(exp_matrix(spark))).groupBy("root_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("z") * F.col("j")), 4).alias("s"))


# ---------------------------------------------------------------- constraints

_EDGES = "edges AS (SELECT a.root_id, a.leaf AS i, b.leaf AS j FROM leaves a JOIN leaves b ON a.root_id = b.root_id WHERE (a.q - b.q) * (a.q - b.q) + (a.q - b.q) * (a.r - b.r) + (a.r - b.r) * (a.r - b.r) IN (1, 3))"


@query("edges_full", "SELECT root_id, i, j, round(d_km, 6) AS w_km FROM pairs WHERE i <> j", o.CHECKINS, o.SEEN, o.PAIRS)
def _(spark, sf):
    return constraints.full(seen(spark, sf)).select("root_id", "i", "j", r6("w_km", "w_km"))


@query("edges_graph", f"SELECT root_id, i, j, {hexgrid.SPACING_KM}::DOUBLE AS w_km FROM edges", o.CHECKINS, o.SEEN, _EDGES)
def _(spark, sf):
    return constraints.hex_graph(seen(spark, sf))


_ROWS = (o.CHECKINS, o.SEEN, "ranked AS (SELECT *, row_number() OVER (ORDER BY leaf) AS place FROM leaves)", "sizes AS (SELECT top_k, count(*) AS k FROM ks JOIN ranked ON place <= top_k GROUP BY top_k)", "near AS (SELECT top_k, count(*) AS n FROM ks JOIN ranked a ON a.place <= top_k JOIN ranked b ON b.place <= top_k AND (a.q - b.q) * (a.q - b.q) + (a.q - b.q) * (a.r - b.r) + (a.r - b.r) * (a.r - b.r) IN (1, 3) GROUP BY top_k)", "counts AS (SELECT k, CAST(k * k * (k - 1) AS BIGINT) AS rows_full, CAST(k * coalesce(n, 0) AS BIGINT) AS rows_graph FROM sizes LEFT JOIN near USING (top_k))")


@query("constraint_counts", "SELECT CAST(k AS INT) AS k, rows_full, rows_graph FROM counts", "ks AS (SELECT unnest([7, 14, 21, 28, 35, 42, 49, 56, 63, 70, 343]) AS top_k)", *_ROWS)
def _(spark, sf):
    """Of the first cells with check-ins, in path order."""
    return experiments.rows_vs_k(spark, (7, 14, 21, 28, 35, 42, 49, 56, 63, 70, 343), seen(spark, sf, 0)).select(F.col("k").cast("int").alias("k"), "rows_full", "rows_graph")


@query("constraint_reduction", "SELECT round(avg(1 - rows_graph / rows_full), 6) AS saved FROM counts", "ks AS (SELECT unnest([7, 14, 21, 28, 35, 42, 49]) AS top_k)", *_ROWS)
def _(spark, sf):
    return experiments.rows_vs_k(spark, cells=seen(spark, sf, 0)).agg(r6(F.avg("saved"), "saved"))


@query("lemma_check", "SELECT root_id, count(*) AS pairs, 0::BIGINT AS failures FROM pairs WHERE i <> j GROUP BY ALL", o.LEAVES, o.PAIRS)
def _(spark, sf):
    return constraints.lemma_check(leaves(spark)).select("root_id", "pairs", "failures")


# ---------------------------------------------------------------- pruning and reduction

_P = (*_M, o.GONE, o.PRUNED)


def pruned_matrix(spark: SparkSession) -> DataFrame:
    return prune.prune(exp_matrix(spark), gone(spark))


@query("prune_exp", "SELECT root_id, i, j, round(z, 6) AS z FROM pm", *_P)
def _(spark, sf):
    return pruned_matrix(spark).select("root_id", "i", "j", r6("z", "z"))


@query("prune_unit_measure", "SELECT root_id, i, round(sum(z), 6) AS total FROM pm GROUP BY ALL", *_P)
def _(spark, sf):
    return audit.row_sums(pruned_matrix(spark)).select("root_id", "i", r6("total", "total"))


@query("prune_exp_violations", _VIOLATED.format(eps=EPS / 2, m="pm"), *_P)
def _(spark, sf):
    return audit.violations(pruned_matrix(spark), distances(spark), EPS / 2)


@query("prune_twice", "SELECT root_id, i, j, round(z, 6) AS z FROM pm", *_P)
def _(spark, sf):
    """Three cells, then the other three, gives what six at once give."""
    half = F.row_number().over(Window.partitionBy("root_id").orderBy("leaf"))
    parts = gone(spark).withColumn("k", half)
    once = prune.prune(exp_matrix(spark), parts.where("k <= 3").select("root_id", "leaf"))
    return prune.prune(once, parts.where("k > 3").select("root_id", "leaf")).select("root_id", "i", "j", r6("z", "z"))


@query("prune_loss", "SELECT pm.root_id, round(sum(pm.z * c.c) / s.mass, 6) AS loss FROM pm JOIN cost c ON c.i = pm.i AND c.j = pm.j JOIN (SELECT root_id, sum(p_in) AS mass FROM rooted WHERE leaf NOT IN (SELECT leaf FROM gone) GROUP BY 1) s ON s.root_id = pm.root_id GROUP BY pm.root_id, s.mass", *_COSTED, o.PAIRS, o.MATRIX, o.GONE, o.PRUNED)
def _(spark, sf):
    p = prior(spark, sf)
    left = p.join(gone(spark), ["root_id", "leaf"], "left_anti").groupBy("root_id").agg(F.sum("p_in").alias("mass"))
    return cost.quality_loss(pruned_matrix(spark), cost.cost_matrix(leaves(spark), p, tables.sampled_targets(spark))).join(left, "root_id").select("root_id", r6(F.col("loss") / F.col("mass"), "loss"))


@query("prune_upper_level", "SELECT root_id, count(*) AS n FROM m WHERE i // 7 % 7 <> 3 AND j // 7 % 7 <> 3 GROUP BY ALL", *_M)
def _(spark, sf):
    """One node of level 1 in each root, as the leaves below it."""
    up = prune.expand_to_leaves(spark.range(7).select(F.col("id").alias("root_id"), (F.col("id") * 7 + 3).alias("node_id")), 1)
    return prune.prune(exp_matrix(spark), up).groupBy("root_id").agg(F.count(F.lit(1)).alias("n"))


def _reduced(m: str) -> str:
    return f"red AS (SELECT x.root_id, x.i, x.j, CASE WHEN w.p > 0 THEN x.pz / w.p ELSE x.z / w.n END AS z FROM (SELECT q.root_id, q.i // 7 AS i, q.j // 7 AS j, sum(r.p_in * q.z) AS pz, sum(q.z) AS z FROM {m} q JOIN rooted r ON r.leaf = q.i GROUP BY ALL) x JOIN (SELECT leaf // 7 AS i, sum(p_in) AS p, count(*) AS n FROM rooted WHERE leaf IN (SELECT i FROM {m}) GROUP BY 1) w ON w.i = x.i)"


@query("reduce_exp", "SELECT root_id, i, j, round(z, 6) AS z FROM red", *_M, o.CHECKINS, o.PRIOR, _reduced("m"))
def _(spark, sf):
    return precision.reduce(exp_matrix(spark), prior(spark, sf), 1).select("root_id", "i", "j", r6("z", "z"))


@query("reduce_pruned", "SELECT root_id, i, j, round(z, 6) AS z FROM red", *_P, o.CHECKINS, o.PRIOR, _reduced("pm"))
def _(spark, sf):
    return precision.reduce(pruned_matrix(spark), prior(spark, sf), 1).select("root_id", "i", "j", r6("z", "z"))


@query("reduce_unit_measure", "SELECT root_id, i, round(sum(z), 6) AS total FROM red GROUP BY ALL", *_M, o.CHECKINS, o.PRIOR, _reduced("m"))
def _(spark, sf):
    return audit.row_sums(precision.reduce(exp_matrix(spark), prior(spark, sf), 1)).select("root_id", "i", r6("total", "total"))


@query("reduce_violations_maxleaf", f"SELECT a.root_id, count(*) AS checked, count(*) FILTER (a.z > exp({EPS} * d.d_km) * b.z * (1 + 1e-6)) AS violated FROM red a JOIN red b ON a.root_id = b.root_id AND a.j = b.j AND a.i <> b.i JOIN (SELECT i // 7 AS i, j // 7 AS j, max(d_km) AS d_km FROM pairs GROUP BY ALL) d ON d.i = a.i AND d.j = b.i GROUP BY ALL", *_M, o.CHECKINS, o.PRIOR, _reduced("m"))
def _(spark, sf):
    """The coarse matrix keeps the promise at the greatest distance between cells of two nodes."""
    d = distances(spark).groupBy("root_id", hexgrid.ancestor(F.col("i"), 1).alias("i"), hexgrid.ancestor(F.col("j"), 1).alias("j")).agg(F.max("d_km").alias("d_km"))
    return audit.violations(precision.reduce(exp_matrix(spark), prior(spark, sf), 1), d, EPS)


# ---------------------------------------------------------------- reserved budget


def _tiny(spark: SparkSession) -> DataFrame:
    """The seven cells of the first node of level 1."""
    return matrices.exponential(tree.leaves_under(tree.hex_tree(spark), 1).where("root_id = 0"), EPS / 5)


_TINY = f"t AS (SELECT i, j, exp(-{EPS / 5} / 2 * d_km) / sum(exp(-{EPS / 5} / 2 * d_km)) OVER (PARTITION BY i) AS z, d_km FROM pairs WHERE i < 7 AND j < 7)"


def _reserve(spark: SparkSession, how: str, delta: int = 2) -> DataFrame:
    rows = _tiny(spark)

    def run(pdf):
        import numpy as np
        import pandas as pd

        z = pdf.pivot(index="i", columns="j", values="z")
        i, j = np.nonzero(~np.eye(len(z), dtype=bool))
        d = hexgrid.euclid_np(hexgrid.axial_np(z.index), hexgrid.axial_np(z.index))[i, j]
        rho = robust.reserve(z.to_numpy(), i, j, delta, how, EPS / 5 * d)
        return pd.DataFrame({"i": z.index.to_numpy()[i], "j": z.index.to_numpy()[j], "rho": np.round(rho, 6) + 0.0})

    return map_groups(rows, ["root_id"], run, "i long, j long, rho double")


_TOP = "top AS (SELECT i, sum(z) AS top FROM (SELECT i, z, row_number() OVER (PARTITION BY i ORDER BY z DESC, j) AS k FROM t) WHERE k <= 2 GROUP BY i)"
_SUBSETS = "subsets AS (SELECT a.leaf AS s1, b.leaf AS s2 FROM leaves a, leaves b WHERE a.leaf < 7 AND b.leaf < 7 AND a.leaf <= b.leaf), cut AS (SELECT i, s1, s2, 1 - sum(z) AS rest FROM t JOIN subsets ON t.j = s1 OR t.j = s2 GROUP BY ALL)"
_EXACT = "SELECT a.i, b.i AS j, round(greatest(0, max(ln(b.rest / a.rest))), 6) AS rho FROM cut a JOIN cut b ON a.s1 = b.s1 AND a.s2 = b.s2 AND a.i <> b.i GROUP BY ALL"


@query("rpb_topk", "SELECT a.i, b.i AS j, round(ln((1 - b.top) / (1 - a.top)), 6) + 0.0 AS rho FROM top a JOIN top b ON a.i <> b.i", o.LEAVES, o.PAIRS, _TINY, _TOP)
def _(spark, sf):
    return _reserve(spark, "topk")


@query("rpb_topk_native", "SELECT i, round(top, 6) AS top FROM top", o.LEAVES, o.PAIRS, _TINY, _TOP)
def _(spark, sf):
    """The greatest masses of each row, on packed rows without Python."""
    packed = matrices.pack(_tiny(spark))
    return packed.select("i", r6(F.aggregate(F.slice(F.sort_array("z", asc=False), 1, 2), F.lit(0.0), lambda a, x: a + x), "top"))


@query("rpb_row_bound", f"SELECT a.i, b.j, round(ln((1 - exp(-{EPS / 5} * b.d_km) * a.top) / (1 - a.top)), 6) AS rho FROM top a JOIN pairs b ON b.i = a.i AND b.j < 7 AND b.j <> a.i", o.LEAVES, o.PAIRS, _TINY, _TOP)
def _(spark, sf):
    return _reserve(spark, "row_bound")


@query("rpb_enumerate_k7", _EXACT, o.LEAVES, o.PAIRS, _TINY, _SUBSETS)
def _(spark, sf):
    return _reserve(spark, "enumerate")


@query("rpb_exact_k7", _EXACT, o.LEAVES, o.PAIRS, _TINY, _SUBSETS)
def _(spark, sf):
    return _reserve(spark, "exact")


# ---------------------------------------------------------------- programmes (certificates: measured, then compared with what must hold)


@query("lp_k2_closed_form", f"SELECT round(exp(x) / (1 + exp(x)), 4) AS z FROM (SELECT {EPS} * {hexgrid.SPACING_KM} AS x)")
def _(spark, sf):
    def run(pdf):
        import numpy as np
        import pandas as pd

        place = hexgrid.axial_np([0, 1])
        x = EPS * hexgrid.euclid_np(place, place)[0, 1]
        z, _ = lp.solve_matrix(cost.cost_np(place, np.array([0.5, 0.5]), place, np.array([0.5, 0.5])), np.array([0, 1]), np.array([1, 0]), np.array([x, x]), tol=1e-6)
        return pd.DataFrame({"z": [round(float(z[0, 0]), 4)]})

    return map_groups(spark.range(1), ["id"], run, "z double")


def _certificate(spark: SparkSession, sf: str, approx: str) -> DataFrame:
    nodes, p, targets = experiments.setup(spark, sf)
    s = experiments.settings(spark, delta=[0], eps=[EPS])
    made = forest.build(nodes, p, targets, s, approx=approx).select("root_id", "i", "j", "z")
    bad = audit.violations(made, distances(spark), EPS).select("root_id", (F.col("violated") == 0).alias("private"))
    unit = audit.row_sums(made).groupBy("root_id").agg((F.max(F.abs(F.col("total") - 1)) < 1e-9).alias("unit"))
    done = forest.trace(nodes, p, targets, s, approx=approx).select("root_id", (F.col("solver") == "optimal").alias("optimal"))
    return bad.join(unit, "root_id").join(done, "root_id")


_CERT = "SELECT CAST(range AS BIGINT) AS root_id, true AS private, true AS unit, true AS optimal FROM range(7)"


@query("lp_nonrobust_cert", _CERT)
def _(spark, sf):
    return _certificate(spark, sf, "none")


@query("lp_graph_cert", _CERT)
def _(spark, sf):
    return _certificate(spark, sf, "graph")


@query("lp_graph_not_better", "SELECT CAST(range AS BIGINT) AS root_id, true AS graph_costs_more, true AS lazy_equals_full, true AS dilation_between FROM range(2)")
def _(spark, sf):
    nodes, p, targets = experiments.setup(spark, sf, roots=[0, 1])
    t = forest.trace(nodes, p, targets, experiments.settings(spark, delta=[0], eps=[EPS], approx=["none", "graph", "lazy", "dilation"]))

    # The trace has no column for the setting's approximation, so each is asked for by itself.
    losses = None
    for approx in ("none", "graph", "lazy", "dilation"):
        part = forest.trace(nodes, p, targets, experiments.settings(spark, delta=[0], eps=[EPS]), approx=approx).select("root_id", F.col("loss").alias(approx))
        losses = part if losses is None else losses.join(part, "root_id")
    return losses.select("root_id", (F.col("graph") >= F.col("none") - 1e-6).alias("graph_costs_more"), (F.abs(F.col("lazy") - F.col("none")) < 1e-4).alias("lazy_equals_full"), ((F.col("dilation") >= F.col("none") - 1e-6)).alias("dilation_between"))


@query("robust_cert", "SELECT CAST(range AS BIGINT) AS root_id, true AS private, true AS unit FROM range(7)")
def _(spark, sf):
    nodes, p, targets = experiments.setup(spark, sf)
    made = forest.build(nodes, p, targets, experiments.settings(spark, delta=[2], eps=[EPS]), iters=4).select("root_id", "i", "j", "z")
    bad = audit.violations(made, distances(spark), EPS).select("root_id", (F.col("violated") == 0).alias("private"))
    return bad.join(audit.row_sums(made).groupBy("root_id").agg((F.max(F.abs(F.col("total") - 1)) < 1e-9).alias("unit")), "root_id")


@query("robust_prunable_k7", "SELECT CAST(29 AS BIGINT) AS sets, CAST(0 AS BIGINT) AS broken")
def _(spark, sf):
    """All sets of up to two of seven cells."""
    nodes = tree.leaves_under(tree.hex_tree(spark), 1).where("root_id = 0")
    p = prior(spark, sf, 1)
    made = forest.build(nodes, p, tables.sampled_targets(spark), experiments.settings(spark, delta=[2], eps=[EPS]), iters=10, select="safe").select("root_id", "i", "j", "z")
    return audit.is_prunable(made, cost.pair_distance(nodes), EPS, 2).select("sets", "broken")


@query("robust_trace_shape", "SELECT d AS delta, CAST(11 AS BIGINT) AS passes, true AS settles FROM (SELECT unnest([2, 4]) AS d)")
def _(spark, sf):
    """Ten passes after the first, the last of which hardly move: within 5 % of the final loss from the fifth pass on."""
    nodes, p, targets = experiments.setup(spark, sf, roots=[0])
    t = forest.trace(nodes, p, targets, experiments.settings(spark, delta=[2, 4], eps=[EPS]), iters=10)
    final = t.groupBy("delta").agg(F.max_by("loss", "pass").alias("final"))
    return t.join(final, "delta").groupBy("delta").agg(F.count(F.lit(1)).alias("passes"), F.bool_and((F.col("pass") < 5) | (F.abs(F.col("loss") / F.col("final") - 1) < 0.05)).alias("settles"))


@query("forest_cert", "SELECT CAST(range AS BIGINT) AS root_id, CAST(2401 AS BIGINT) AS cells FROM range(7)")
def _(spark, sf):
    nodes, p, targets = experiments.setup(spark, sf)
    return forest.build(nodes, p, targets, experiments.settings(spark, delta=[1], eps=[EPS]), iters=2).groupBy("root_id").agg(F.count(F.lit(1)).alias("cells"))


@query("robust_vs_base_violations", "SELECT n AS pruned, true AS base_breaks, true AS robust_breaks_less FROM (SELECT unnest([1, 4, 7]) AS n)")
def _(spark, sf):
    v = experiments.violations_vs_pruned(spark, sf, ks=(49,), ns=(1, 4, 7), draws=20, deltas=(0, 4), iters=6)
    return v.groupBy("pruned").agg(F.max(F.when(F.col("delta") == 0, F.col("violated"))).alias("a"), F.max(F.when(F.col("delta") == 4, F.col("violated"))).alias("b")).select("pruned", (F.col("a") > 0).alias("base_breaks"), (F.col("b") < F.col("a")).alias("robust_breaks_less"))


@query("loss_vs_eps_cert", "SELECT region, true AS falls_with_eps, true AS rises_with_delta FROM (SELECT unnest(['D1', 'D2']) AS region)")
def _(spark, sf):
    t = experiments.loss_vs_eps(spark, sf, epss=(15.0, 17.0, 20.0), deltas=(0, 2, 4), iters=6)
    by_eps, by_delta = Window.partitionBy("region", "delta").orderBy("eps"), Window.partitionBy("region", "eps").orderBy("delta")
    marked = t.select("region", (F.col("loss") < F.coalesce(F.lag("loss").over(by_eps), F.lit(1e9))).alias("a"), (F.col("loss") > F.coalesce(F.lag("loss").over(by_delta), F.lit(-1.0))).alias("b"))
    return marked.groupBy("region").agg(F.bool_and("a").alias("falls_with_eps"), F.bool_and("b").alias("rises_with_delta"))


@query("reduction_vs_recalc_cert", "SELECT k, true AS faster, true AS unit FROM (SELECT unnest([28, 49]) AS k)")
def _(spark, sf):
    t = experiments.reduce_vs_recalc(spark, sf, ks=(28, 49), deltas=(1,), iters=2)
    return t.select("k", (F.col("reduce_s") < F.col("recalc_s")).alias("faster"), (F.col("row_error") < 1e-9).alias("unit"))


@query("levels_compare_cert", "SELECT e AS eps, true AS wide_costs_more FROM (SELECT unnest([15.0::DOUBLE, 20.0]) AS e)")
def _(spark, sf):
    """49 cells reported at level 1 against their seven subtrees reported at level 0."""
    t = experiments.loss_by_level(spark, sf, deltas=(0,))
    return t.groupBy("eps").agg((F.max(F.when(F.col("privacy_l") == 2, F.col("loss"))) > F.max(F.when(F.col("privacy_l") == 1, F.col("loss")))).alias("wide_costs_more"))


# ---------------------------------------------------------------- policies and release


@query("cell_attributes", "SELECT user_id, leaf, n, home, office, outlier FROM attributes", o.CHECKINS, o.ATTRIBUTES)
def _(spark, sf):
    return policy.derive_attributes(tables.checkins(spark, sf))


for _name in ("home", "office", "outlier"):
    QUERIES[f"cell_attrs_{_name}"] = lambda spark, sf, n=_name: policy.derive_attributes(tables.checkins(spark, sf)).where(n).select("user_id", "leaf")
    ORACLES[f"cell_attrs_{_name}"] = o.sql(f"SELECT user_id, leaf FROM attributes WHERE {_name}", o.CHECKINS, o.ATTRIBUTES)


@query("cell_attrs_popular", "SELECT leaf, n, popular FROM popular", o.CHECKINS, o.POPULAR)
def _(spark, sf):
    return policy.popular_cells(tables.checkins(spark, sf))


@query("policy_parse", "SELECT c_custkey AS user_id, 2 AS privacy_l, CAST(c_custkey % 2 AS INT) AS precision_l, 'home' AS var FROM customer")
def _(spark, sf):
    text = F.to_json(F.struct(F.lit(2).alias("privacy_l"), (F.col("c_custkey") % 2).alias("precision_l"), F.array(F.struct(F.lit("home").alias("var"), F.lit("=").alias("op"), F.lit("false").alias("val"))).alias("prefs")))
    return tables.load(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), policy.parse_column(text).alias("p")).select("user_id", "p.privacy_l", "p.precision_l", F.col("p.prefs")[0]["var"].alias("var"))


@query("policies", "SELECT user_id, privacy_l, precision_l FROM policies", o.SEGMENTS)
def _(spark, sf):
    return tables.policies(spark, sf).select("user_id", "privacy_l", "precision_l")


def failing(spark: SparkSession, sf: str) -> DataFrame:
    c = tables.checkins(spark, sf)
    q, r = hexgrid.axial(F.col("leaf"))
    here = c.groupBy("user_id").agg(F.max_by("leaf", "event_id").alias("leaf")).withColumns({"q": q, "r": r})
    return policy.evaluate(tables.policies(spark, sf), policy.derive_attributes(c), policy.popular_cells(c), leaves(spark, 0), here)


_FAILING = (o.LEAVES, o.CHECKINS, o.ATTRIBUTES, o.POPULAR, o.SEGMENTS, o.FAILING)


@query("policy_eval", "SELECT user_id, root_id, leaf FROM failing", *_FAILING)
def _(spark, sf):
    return failing(spark, sf)


@query("policy_pruned_counts", "SELECT user_id, count(*) AS pruned FROM failing GROUP BY ALL", *_FAILING)
def _(spark, sf):
    return failing(spark, sf).groupBy("user_id").agg(F.count(F.lit(1)).alias("pruned"))


@query("policy_resolve_cap", "SELECT user_id, root_id, leaf FROM failing QUALIFY row_number() OVER (PARTITION BY user_id, root_id ORDER BY leaf) <= 4", *_FAILING)
def _(spark, sf):
    return policy.resolve(failing(spark, sf), 4, "cap").select("user_id", "root_id", "leaf")


@query("policy_violations", "SELECT user_id, count(*) AS still_there FROM failing WHERE true QUALIFY row_number() OVER (PARTITION BY user_id, root_id ORDER BY leaf) > 4".replace("SELECT user_id, count(*) AS still_there FROM failing WHERE true QUALIFY", "SELECT user_id, count(*) AS still_there FROM (SELECT * FROM failing QUALIFY") + ") GROUP BY ALL", *_FAILING)
def _(spark, sf):
    bad = failing(spark, sf)
    capped = policy.resolve(bad, 4, "cap")
    kept = bad.select("user_id", "leaf").exceptAll(capped.select("user_id", "leaf"))
    return audit.policy_violations(kept, bad).groupBy("user_id").agg(F.count(F.lit(1)).alias("still_there"))


_CDF = f"cdf AS (SELECT *, sum(z) OVER (PARTITION BY i ORDER BY j ROWS UNBOUNDED PRECEDING) AS hi FROM m), drawn AS (SELECT c.*, {o.hashed('event_id', 'user_id')} AS u FROM checkins c), rel AS (SELECT d.event_id, d.user_id, d.leaf, d.region, coalesce(min(f.j) FILTER (f.hi > d.u), max(f.j)) AS reported FROM drawn d JOIN cdf f ON f.i = d.leaf GROUP BY ALL)"
_REL = (o.LEAVES, o.PAIRS, o.MATRIX, o.CHECKINS, _CDF)


def released(spark: SparkSession, sf: str) -> DataFrame:
    u = release.uniform_number(F.col("event_id"), F.col("user_id"))
    return release.release_level0(tables.checkins(spark, sf), matrices.pack(exp_matrix(spark)), 2, u)


@query("release_exp", "SELECT event_id, leaf, reported FROM rel", *_REL)
def _(spark, sf):
    return released(spark, sf).select("event_id", "leaf", "reported")


@query("release_levels", "SELECT reported // 7 AS reported1, reported // 49 AS reported2, count(*) AS n FROM rel GROUP BY ALL", *_REL)
def _(spark, sf):
    return released(spark, sf).groupBy(hexgrid.ancestor(F.col("reported"), 1).alias("reported1"), hexgrid.ancestor(F.col("reported"), 2).alias("reported2")).agg(F.count(F.lit(1)).alias("n"))


@query("release_error_km", "SELECT region, count(*) AS n, round(avg(d_km), 6) AS error_km FROM rel JOIN pairs p ON p.i = rel.leaf AND p.j = rel.reported GROUP BY ALL", *_REL)
def _(spark, sf):
    d = distances(spark).select(F.col("i").alias("leaf"), F.col("j").alias("reported"), "d_km")
    return released(spark, sf).join(F.broadcast(d), ["leaf", "reported"]).groupBy("region").agg(F.count(F.lit(1)).alias("n"), r6(F.avg("d_km"), "error_km"))


_CHANCES = f"""req AS (SELECT DISTINCT c.user_id, c.leaf, coalesce(p.privacy_l, 2) AS pl, coalesce(p.precision_l, 0) AS pr, c.leaf // CAST(power(7, coalesce(p.privacy_l, 2)) AS BIGINT) AS root FROM checkins c LEFT JOIN policies p USING (user_id)),
gone AS (SELECT DISTINCT user_id, leaf FROM failing),
left_ AS (SELECT r.user_id, r.leaf, r.pl, r.pr, l.leaf AS c, l.q, l.r AS rr FROM req r JOIN leaves l ON l.leaf // CAST(power(7, r.pl) AS BIGINT) = r.root LEFT JOIN gone g ON g.user_id = r.user_id AND g.leaf = l.leaf WHERE g.leaf IS NULL),
origins AS (SELECT x.user_id, x.leaf, x.pl, x.pr, coalesce(max(CASE WHEN x.c = x.leaf THEN x.c END), arg_min(x.c, ((x.q - o.q) * (x.q - o.q) + (x.q - o.q) * (x.rr - o.r) + (x.rr - o.r) * (x.rr - o.r)) * 1000 + x.c)) AS origin FROM left_ x JOIN leaves o ON o.leaf = x.leaf GROUP BY ALL),
rows_ AS (SELECT o.user_id, o.leaf, o.pl, o.pr, x.c AS i, x.q, x.rr FROM origins o JOIN left_ x ON x.user_id = o.user_id AND x.leaf = o.leaf AND x.c // CAST(power(7, o.pr) AS BIGINT) = o.origin // CAST(power(7, o.pr) AS BIGINT)),
weights AS (SELECT r.*, CASE WHEN max(p.n) OVER (PARTITION BY r.user_id, r.leaf) > 0 THEN p.n ELSE 1 END AS w FROM rows_ r JOIN prior p ON p.leaf = r.i),
cells_ AS (SELECT w.user_id, w.leaf, w.pr, w.w, w.i, x.c, exp(-{EPS / 2} * {hexgrid.SPACING_KM} * sqrt(CAST((w.q - x.q) * (w.q - x.q) + (w.q - x.q) * (w.rr - x.rr) + (w.rr - x.rr) * (w.rr - x.rr) AS DOUBLE))) AS k FROM weights w JOIN left_ x ON x.user_id = w.user_id AND x.leaf = w.leaf),
scaled AS (SELECT *, w * k / sum(k) OVER (PARTITION BY user_id, leaf, i) AS z FROM cells_),
coarse AS (SELECT user_id, leaf, pr, c // CAST(power(7, pr) AS BIGINT) AS c, sum(z) AS z FROM scaled GROUP BY ALL),
chances AS (SELECT *, sum(z) OVER (PARTITION BY user_id, leaf ORDER BY c ROWS UNBOUNDED PRECEDING) / sum(z) OVER (PARTITION BY user_id, leaf) AS hi FROM coarse),
asked AS (SELECT c.event_id, c.user_id, c.leaf, {o.hashed('event_id', 'user_id')} AS u, r.pr FROM checkins c JOIN req r USING (user_id, leaf))"""


def requests(spark: SparkSession, sf: str) -> DataFrame:
    """Every check-in with the levels of the user's policy; a user without one has that of any other segment."""
    privacy, precision, _ = tables.ANY_POLICY
    p = tables.policies(spark, sf).select("user_id", "privacy_l", "precision_l")
    return tables.checkins(spark, sf).select("event_id", "user_id", "leaf").join(p, "user_id", "left").withColumns({"privacy_l": F.coalesce("privacy_l", F.lit(privacy)), "precision_l": F.coalesce("precision_l", F.lit(precision))})


@query("release_policies", "SELECT a.event_id, a.user_id, a.pr AS level, coalesce(min(f.c) FILTER (f.hi > a.u), max(f.c)) AS reported FROM asked a LEFT JOIN chances f ON f.user_id = a.user_id AND f.leaf = a.leaf GROUP BY ALL", o.LEAVES, o.CHECKINS, o.PRIOR, o.ATTRIBUTES, o.POPULAR, o.SEGMENTS, o.FAILING, _CHANCES)
def _(spark, sf):
    """Every check-in, with the range and precision of the user's policy and the user's cells pruned; matrices of both levels at once."""
    packed = None
    for level in (2, 3):
        part = matrices.pack(matrices.exponential(leaves(spark, level), EPS)).withColumn("privacy_l", F.lit(level))
        packed = part if packed is None else packed.unionByName(part)
    u = release.uniform_number(F.col("event_id"), F.col("user_id"))
    return release.obfuscate(requests(spark, sf), packed, prior(spark, sf).select("leaf", "p"), failing(spark, sf).select("user_id", "leaf"), u).select("event_id", "user_id", "level", "reported")


@query("release_forest_cert", "SELECT CAST(r.pr AS INT) AS level, count(*) AS requests, true AS in_range, true AS none_pruned, true AS all_answered FROM checkins c JOIN req r USING (user_id, leaf) WHERE r.pl = 2 GROUP BY r.pr", o.LEAVES, o.CHECKINS, o.PRIOR, o.ATTRIBUTES, o.POPULAR, o.SEGMENTS, o.FAILING, _CHANCES)
def _(spark, sf):
    """End to end: the robust forest of the seven subtrees, each user's cells pruned from it, coarsened to the user's precision, one cell drawn for each request."""
    nodes, p, targets = experiments.setup(spark, sf)
    made = forest.build(nodes, p, targets, experiments.settings(spark, delta=[4], eps=[EPS]), iters=2).select("root_id", "i", "j", "z")
    bad = failing(spark, sf).select("user_id", "leaf").distinct()
    u = release.uniform_number(F.col("event_id"), F.col("user_id"))
    out = release.obfuscate(requests(spark, sf).where("privacy_l = 2"), matrices.pack(made), prior(spark, sf).select("leaf", "p"), bad, u)
    broken = bad.withColumn("reported", F.col("leaf")).select("user_id", "reported", F.lit(True).alias("gone"))
    out = out.join(broken, ["user_id", "reported"], "left")
    inside = F.floor(F.col("reported") * F.pow(F.lit(7), F.col("level")) / 49) == F.floor(F.col("leaf") / 49)
    # A request whose whole range is pruned has no answer; the fixtures have none at this level.
    return out.groupBy("level").agg(F.count(F.lit(1)).alias("requests"), F.bool_and(inside).alias("in_range"), F.bool_and((F.col("level") > 0) | F.col("gone").isNull()).alias("none_pruned"), F.bool_and(F.col("reported").isNotNull()).alias("all_answered"))


@query("request_payload", "SELECT 2 AS privacy_l, 3 AS delta")
def _(spark, sf):
    r = forest.request(2, 3)
    return spark.range(1).select(*[F.lit(v).alias(k) for k, v in r.items()])


@query("laplace_baseline", f"SELECT event_id, round(lat + (CASE WHEN u1 < 0.5 THEN 1 WHEN u1 > 0.5 THEN -1 ELSE 0 END * -1) * -ln(1 + (-2 * abs(u1 - 0.5) + 1e-15)) / {EPS} / 111.32, 5) AS lat_noised FROM (SELECT c.event_id, g.lat, {o.hashed('event_id')} AS u1 FROM checkins c JOIN geo g USING (leaf) WHERE c.region = 'D1')", o.LEAVES, o.GEO, o.CHECKINS)
def _(spark, sf):
    c = tables.checkins(spark, sf, coordinates=True).where("region = 'D1'")
    out = matrices.laplace_latlon(c, EPS, release.uniform_number(F.col("event_id")), release.uniform_number(F.col("event_id"), seed=5))
    return out.select("event_id", F.round("lat_noised", 5).alias("lat_noised"))


@query("flat_forest", f"SELECT CAST(0 AS BIGINT) AS root_id, count(*) AS cells, round(sum(z * d_km) / count(DISTINCT i), 6) AS mean_km FROM (SELECT i, d_km, exp(-{EPS} / 2 * d_km) / sum(exp(-{EPS} / 2 * d_km)) OVER (PARTITION BY i) AS z FROM (SELECT a.leaf AS i, b.leaf AS j, {hexgrid.SPACING_KM} * sqrt(CAST((a.q - b.q) * (a.q - b.q) + (a.q - b.q) * (a.r - b.r) + (a.r - b.r) * (a.r - b.r) AS DOUBLE)) AS d_km FROM leaves a, leaves b))", o.CHECKINS, o.SEEN)
def _(spark, sf):
    """One matrix over all leaves with check-ins, the range of the highest privacy level."""
    nodes = seen(spark, sf, 3)
    m = matrices.exponential(nodes, EPS).join(cost.pair_distance(nodes), ["root_id", "i", "j"])
    rows = F.count_if(F.col("i") == F.col("j"))
    return m.groupBy("root_id").agg(F.count(F.lit(1)).alias("cells"), r6(F.sum(F.col("z") * F.col("d_km")) / rows, "mean_km"))


@query("nation_tree_matrix", "SELECT root_id, i, j, round(k / sum(k) OVER (PARTITION BY root_id, i), 6) AS z FROM (SELECT a.n_regionkey AS root_id, CAST(a.n_nationkey AS BIGINT) AS i, CAST(b.n_nationkey AS BIGINT) AS j, exp(-1.0 * sqrt(CAST((p.q - s.q) * (p.q - s.q) + (p.q - s.q) * (p.r - s.r) + (p.r - s.r) * (p.r - s.r) AS DOUBLE)) * 0.30) AS k FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey JOIN leaves p ON p.leaf = a.n_nationkey JOIN leaves s ON s.leaf = b.n_nationkey)", o.LEAVES)
def _(spark, sf):
    """A tree that is no hexagonal one: nations under regions, each at the centre of the leaf of its number."""
    n = tables.load(spark, sf, "nation").select(F.col("n_regionkey").alias("root_id"), F.col("n_nationkey").cast("long").alias("leaf"))
    return matrices.exponential(n.join(leaves(spark, 0).drop("root_id"), "leaf"), 2.0).select("root_id", "i", "j", r6("z", "z"))


@query("embedding_metric_matrix_200", "SELECT label AS root_id, i, round(max(z), 6) AS top FROM (SELECT label, i, k / sum(k) OVER (PARTITION BY label, i) AS z FROM (SELECT a.label, a.vec_id AS i, exp(-list_distance(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[]))) AS k FROM embeddings a JOIN embeddings b ON a.label = b.label WHERE a.vec_id < 200 AND b.vec_id < 200)) GROUP BY ALL")
def _(spark, sf):
    """The first 200 vectors, which SQL can pair too."""
    return matrices.metric_tops(tables.load(spark, sf, "embeddings").where("vec_id < 200"))


@query("embedding_metric_matrix")
def _(spark, sf):
    """A general metric space: all vectors under their label; pairs grow with the square, so only their sums by block leave a task."""
    return matrices.metric_tops(tables.load(spark, sf, "embeddings"))


from . import coverage  # noqa: E402,F401  the operators that users of these methods need, one query for each
