"""SQL pieces that the oracle queries share. They follow the fixture rules in SQL's own terms, so that both engines reach the same rows apart from each other."""

from __future__ import annotations

from .functions import hexgrid

EPS = 15.0


def _digits(axis: int) -> str:
    return " + ".join(f"list_extract({list(offsets[axis])}, CAST((leaf // {7**k}) % 7 AS INT) + 1)" for k, offsets in enumerate(hexgrid.digit_offsets()))


def _leaves(of: str) -> str:
    return f"""leaves AS (SELECT leaf, leaf // 49 AS root_id, q, r, {hexgrid.SPACING_KM} * (q + r / 2.0) AS x_km, {hexgrid.SPACING_KM} * sqrt(3.0) / 2 * r AS y_km
  FROM (SELECT leaf, {_digits(0)} AS q, {_digits(1)} AS r FROM ({of})))"""


LEAVES = _leaves("SELECT range AS leaf FROM range(343)")
#: The leaves that have check-ins; after CHECKINS.
SEEN = _leaves("SELECT DISTINCT leaf FROM checkins WHERE leaf IS NOT NULL")
GEO = f"""geo AS (SELECT *, {hexgrid.ORIGINS['D1'][0]} + y_km / {hexgrid.KM_PER_DEGREE} AS lat, {hexgrid.ORIGINS['D1'][1]} + x_km / ({hexgrid.KM_PER_DEGREE} * cos(radians({hexgrid.ORIGINS['D1'][0]}))) AS lon FROM leaves)"""
CHECKINS = """base AS (SELECT event_id, user_id, ts, CAST(hour(ts) AS INT) AS h, CAST(json_extract_string(props, '$.k') AS INT) AS k, value FROM events),
checkins AS (SELECT event_id, user_id, ts, h, k, CAST(CASE WHEN (h >= 22 OR h < 6) AND k < 60 THEN (user_id * 37 + 11) % 343 WHEN h BETWEEN 9 AND 16 AND k < 60 THEN (user_id * 53 + 29) % 343
  ELSE least(48, floor(value / 4)) * 7 + k % 7 END AS BIGINT) AS leaf, CASE WHEN user_id % 4 <> 3 THEN 'D1' ELSE 'D2' END AS region FROM base)"""
PRIOR = """counted AS (SELECT leaf, count(*) AS n FROM checkins WHERE region = 'D1' GROUP BY leaf),
prior AS (SELECT l.leaf, l.root_id, coalesce(c.n, 0) AS n, coalesce(c.n, 0) / sum(coalesce(c.n, 0)) OVER () AS p FROM leaves l LEFT JOIN counted c USING (leaf)),
rooted AS (SELECT *, CASE WHEN sum(p) OVER (PARTITION BY root_id) > 0 THEN p / sum(p) OVER (PARTITION BY root_id) ELSE 1.0 / count(*) OVER (PARTITION BY root_id) END AS p_in FROM prior)"""
PAIRS = f"""pairs AS (SELECT a.root_id, a.leaf AS i, b.leaf AS j, {hexgrid.SPACING_KM} * sqrt(CAST((a.q - b.q) * (a.q - b.q) + (a.q - b.q) * (a.r - b.r) + (a.r - b.r) * (a.r - b.r) AS DOUBLE)) AS d_km
  FROM leaves a JOIN leaves b USING (root_id))"""
MATRIX = f"""raw AS (SELECT *, exp(-{EPS} / 2 * d_km) AS k FROM pairs),
m AS (SELECT root_id, i, j, d_km, k / sum(k) OVER (PARTITION BY root_id, i) AS z FROM raw)"""
TARGETS = """targets AS (SELECT leaf AS target, 1.0 / 49 AS w FROM (SELECT leaf FROM leaves ORDER BY (leaf * 97 + 13) % 343, leaf LIMIT 49))"""
TARGET_DISTANCE = f"""td AS (SELECT l.root_id, l.leaf, t.target, t.w, {hexgrid.SPACING_KM} * sqrt(CAST((l.q - g.q) * (l.q - g.q) + (l.q - g.q) * (l.r - g.r) + (l.r - g.r) * (l.r - g.r) AS DOUBLE)) AS d_km
  FROM leaves l CROSS JOIN targets t JOIN leaves g ON g.leaf = t.target)"""
COST = """u AS (SELECT a.root_id, a.leaf AS i, b.leaf AS j, sum(a.w * abs(a.d_km - b.d_km)) AS u FROM td a JOIN td b ON a.root_id = b.root_id AND a.target = b.target GROUP BY ALL),
cost AS (SELECT u.root_id, u.i, u.j, r.p_in * u.u AS c FROM u JOIN rooted r ON r.leaf = u.i)"""
#: Six leaves of each root, by the order of draw 0.
GONE = """gone AS (SELECT root_id, leaf FROM (SELECT root_id, leaf, row_number() OVER (PARTITION BY root_id ORDER BY ((leaf + 1) * 7919) % 1000003, leaf) AS k FROM leaves) WHERE k <= 6)"""
PRUNED = """pm AS (SELECT m.root_id, m.i, m.j, m.d_km, m.z / sum(m.z) OVER (PARTITION BY m.root_id, m.i) AS z FROM m
  WHERE NOT EXISTS (SELECT 1 FROM gone g WHERE g.leaf = m.i) AND NOT EXISTS (SELECT 1 FROM gone g WHERE g.leaf = m.j))"""
ATTRIBUTES = """cells AS (SELECT user_id, leaf, count(*) AS n, count(*) FILTER (h >= 22 OR h < 6) AS nights, count(*) FILTER (h BETWEEN 9 AND 16 AND isodow(ts) <= 5) AS works, bool_or(h < 6) AS early FROM checkins GROUP BY ALL),
attributes AS (SELECT user_id, leaf, n, row_number() OVER (PARTITION BY user_id ORDER BY nights DESC, leaf) = 1 AND nights > 0 AS home,
  row_number() OVER (PARTITION BY user_id ORDER BY works DESC, leaf) = 1 AND works > 0 AS office, n = 1 AND early AS outlier FROM cells)"""
POPULAR = """visits AS (SELECT leaf, count(*) AS n FROM checkins GROUP BY leaf),
popular AS (SELECT leaf, n, n >= (SELECT quantile_cont(n, 0.5) FROM visits) AS popular FROM visits)"""
SEGMENTS = """policies AS (SELECT c_custkey AS user_id, CASE WHEN c_mktsegment IN ('FURNITURE', 'MACHINERY') THEN 3 ELSE 2 END AS privacy_l,
  CASE WHEN c_mktsegment IN ('BUILDING', 'FURNITURE') THEN 1 ELSE 0 END AS precision_l, c_mktsegment AS segment FROM customer)"""
#: Where each user was last, and the cells of the range that a preference rules out.
FAILING = f"""here AS (SELECT user_id, arg_max(leaf, event_id) AS here FROM checkins GROUP BY user_id),
ranges AS (SELECT p.user_id, p.segment, p.privacy_l, h.here, h.here // CAST(power(7, p.privacy_l) AS BIGINT) AS root_id, o.q AS hq, o.r AS hr FROM policies p JOIN here h USING (user_id) JOIN leaves o ON o.leaf = h.here
  WHERE p.segment IN ('AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY')),
known AS (SELECT r.user_id, r.root_id, r.segment, l.leaf, coalesce(a.home, false) AS home, coalesce(a.office, false) AS office, coalesce(a.outlier, false) AS outlier, coalesce(v.popular, false) AS popular,
  {hexgrid.SPACING_KM} * sqrt(CAST((l.q - hq) * (l.q - hq) + (l.q - hq) * (l.r - hr) + (l.r - hr) * (l.r - hr) AS DOUBLE)) AS distance
  FROM ranges r JOIN leaves l ON l.leaf // CAST(power(7, r.privacy_l) AS BIGINT) = r.root_id LEFT JOIN popular v ON v.leaf = l.leaf LEFT JOIN attributes a ON a.user_id = r.user_id AND a.leaf = l.leaf),
failing AS (SELECT user_id, root_id, leaf FROM known WHERE NOT CASE segment WHEN 'AUTOMOBILE' THEN NOT home WHEN 'BUILDING' THEN NOT office AND NOT home WHEN 'FURNITURE' THEN popular
  WHEN 'HOUSEHOLD' THEN NOT outlier AND distance <= 1.0 ELSE popular AND distance <= 5 * 1.609344 END)"""


def hashed(*columns: str, seed: int = 0) -> str:
    """The reproducible number of release.uniform_number."""
    h = str(seed % 1000003)
    for c in columns:
        h = f"(({h}) * 7919 + {c} * 104729 + 12345) % 1000003"
        h = f"(({h}) * ({h}) + ({h}) * 31 + 17) % 1000003"
    return f"(({h}) / 1000003.0)"


def sql(select: str, *ctes: str) -> str:
    return f"WITH {', '.join(ctes)} {select}" if ctes else select
