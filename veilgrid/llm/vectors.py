"""Embedding near-duplicates over a robust-pruned flat graph.

Vectors of one label are dealt to cluster shards that overlap. In each shard every vector is linked to near ones that no nearer neighbour covers (robust
pruning), so a greedy walk over few edges reaches any neighbourhood; the adjacency lists of overlapping shards are united. Each vector then searches
from its shard's medoid, and once it is near, the search expands through everything in range. Candidates are verified in double precision.

Copies are one vector with a weight; a shard with more vectors than one task takes is searched block against block; links are counted and merged into a
spanning forest where they are found, so no pair ever leaves its task."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import map_arrow, map_groups
from . import common

#: Cosine from which vectors link.
RANGE = 0.98
#: Vectors of a shard, about, and of one block of a shard at most; shards that each vector joins.
SHARD, BLOCK, OVERLAP = 512, 1024, 2
#: Mean cosine to its own direction from which a cell is not split further: its vectors are likely to link, and blocks against blocks find all that do.
TIGHT = 0.9
#: Degree of the graph, candidates that pruning chooses from, slack of pruning, width of the search.
DEGREE, POOL, SLACK, BEAM = 24, 64, 1.2, 32
#: Vectors of each cell that centres are fitted on at most, centres of a cell at most, rounds of fitting.
FIT, FAN, ROUNDS = 2048, 32, 6
#: Queries of the recall audit at most, mean recall of those with links below which the index is built again with more overlap, and how often at most;
#: after that, blocks are compared with blocks by their products.
AUDIT, LEAST_RECALL, TRIES = 256, 0.98, 3


def unit(x: np.ndarray) -> np.ndarray:
    """Rows of unit length; scaled first, so that squares neither overflow nor vanish."""
    x = np.asarray(x, dtype=np.float64)
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _stack(column: pa.Array | pd.Series) -> np.ndarray:
    return np.stack([np.asarray(v, dtype=np.float64) for v in (column.to_pylist() if isinstance(column, pa.Array) else column)])


# ---------------------------------------------------------------- graph


def prune(dist: np.ndarray, pool: np.ndarray, degree: int = DEGREE, slack: float = SLACK) -> np.ndarray:
    """For every vector, up to degree neighbours out of its pool (numbers, -1 for none): nearest first, and none that a chosen one covers, i.e. is nearer
    to by the slack. All vectors take their nth neighbour together."""
    n = len(dist)
    me = np.arange(n)
    own = np.where(pool >= 0, dist[me[:, None], pool], np.inf)
    own[pool == me[:, None]] = np.inf
    out = np.full((n, degree), -1, dtype=np.int64)
    for k in range(degree):
        at = own.argmin(1)
        open_ = np.isfinite(own[me, at])
        if not open_.any():
            break
        chosen = pool[me, at]
        out[open_, k] = chosen[open_]
        covered = slack * dist[chosen[:, None], pool] <= own
        own = np.where(open_[:, None] & covered, np.inf, own)
        own[me[open_], at[open_]] = np.inf
    return out


def graph(x: np.ndarray, degree: int = DEGREE) -> np.ndarray:
    """Adjacency lists (n x degree, -1 for none) of unit vectors: near candidates and some far ones are pruned, then edges go both ways and are pruned again."""
    n = len(x)
    if n == 1:
        return np.full((1, degree), -1, dtype=np.int64)
    dist = np.sqrt(np.maximum(0, 2 - 2 * (x @ x.T)))
    near = min(POOL, n - 1)
    pool = np.argpartition(dist, near, axis=1)[:, : near + 1]
    far = (np.arange(n)[:, None] * 31 + np.arange(1, 17)[None] * 97 + 13) % n
    first = prune(dist, np.concatenate([pool, far], axis=1), degree)
    a, k = np.nonzero(first >= 0)
    b = first[a, k]
    both_a, both_b = np.concatenate([a, b]), np.concatenate([b, a])
    code = np.unique(both_a * n + both_b)
    both_a, both_b = code // n, code % n
    begin = np.searchsorted(both_a, np.arange(n))
    width = int(np.bincount(both_a, minlength=n).max())
    pool = np.full((n, width), -1, dtype=np.int64)
    pool[both_a, np.arange(len(both_a)) - begin[both_a]] = both_b
    if width <= degree:
        return np.pad(pool, ((0, 0), (0, degree - width)), constant_values=-1)
    return prune(dist, pool, degree)


def medoid(x: np.ndarray) -> int:
    return int((x @ x.mean(0)).argmax())


def search(x: np.ndarray, adjacency: np.ndarray, queries: np.ndarray, least: float = RANGE, beam: int = BEAM) -> np.ndarray:
    """Which vectors (columns) are in range of which queries (rows), found by walking the graph from the medoid: the best unexpanded vector of the beam is
    expanded until the beam has none; what is in range is then expanded without bound. All queries walk together."""
    n, q = len(x), len(queries)
    rows = np.arange(q)
    seen = np.zeros((q, n), dtype=bool)
    start = medoid(x)
    width = min(beam, n)
    ids = np.full((q, width), -1, dtype=np.int64)
    sims = np.full((q, width), -np.inf)
    done = np.ones((q, width), dtype=bool)
    ids[:, 0], sims[:, 0], done[:, 0] = start, queries @ x[start], False
    seen[:, start] = True
    in_range = np.zeros((q, n), dtype=bool)
    in_range[:, start] = sims[:, 0] >= least
    active = rows
    while len(active):
        best = np.where(done[active], -np.inf, sims[active]).argmax(1)
        node = ids[active, best]
        done[active, best] = True
        next_ = adjacency[node]
        fresh = (next_ >= 0) & ~seen[active[:, None], next_]
        ai, ki = np.nonzero(fresh)
        new = next_[ai, ki]
        seen[active[ai], new] = True
        s = np.einsum("ij,ij->i", queries[active[ai]], x[new])
        in_range[active[ai], new] = s >= least
        fill_ids = np.full(next_.shape, -1, dtype=np.int64)
        fill = np.full(next_.shape, -np.inf)
        fill_ids[ai, ki], fill[ai, ki] = new, s
        all_ids, all_sims = np.concatenate([ids[active], fill_ids], 1), np.concatenate([sims[active], fill], 1)
        all_done = np.concatenate([done[active], fill_ids < 0], 1)
        top = np.argpartition(-all_sims, width - 1, axis=1)[:, :width] if all_sims.shape[1] > width else np.arange(width)[None].repeat(len(active), 0)
        r = np.arange(len(active))[:, None]
        ids[active], sims[active], done[active] = all_ids[r, top], all_sims[r, top], all_done[r, top]
        active = active[(~done[active]).any(1)]
    # Expansion: neighbours of what is in range, as long as something new is in range.
    edges = np.zeros((n, n), dtype=np.float32)
    a, k = np.nonzero(adjacency >= 0)
    edges[a, adjacency[a, k]] = 1
    edges[adjacency[a, k], a] = 1
    frontier = in_range.copy()
    while frontier.any():
        live = np.flatnonzero(frontier.any(1))
        reach = (frontier[live].astype(np.float32) @ edges > 0) & ~seen[live]
        ai, new = np.nonzero(reach)
        frontier[:] = False
        for c in range(0, len(ai), 1 << 14):
            i, j = live[ai[c : c + (1 << 14)]], new[c : c + (1 << 14)]
            hit = np.einsum("ij,ij->i", queries[i], x[j]) >= least
            seen[i, j] = True
            in_range[i[hit], j[hit]] = True
            frontier[i[hit], j[hit]] = True
    return in_range


# ---------------------------------------------------------------- shards


def fit_centres(x: np.ndarray, k: int) -> np.ndarray:
    """k unit centres by spherical k-means, begun from vectors that are far apart."""
    chosen = [0]
    closest = x @ x[0]
    for _ in range(min(k, len(x)) - 1):
        chosen.append(int(closest.argmin()))
        closest = np.maximum(closest, x @ x[chosen[-1]])
    centres = x[chosen]
    for _ in range(ROUNDS):
        own = (x @ centres.T).argmax(1)
        sums = np.zeros_like(centres)
        np.add.at(sums, own, x)
        norm = np.linalg.norm(sums, axis=1, keepdims=True)
        centres = np.where(norm > 1e-12, sums / np.maximum(norm, 1e-12), centres)
    return centres


def _deal(spark: SparkSession, rows: DataFrame, overlap: int) -> DataFrame:
    """rows (id, cell, vec) -> (id, cell, vec): each vector in the cells of its nearest centres; cells are split again until they are small or tight."""
    finished, depth = None, 0
    while True:
        sizes = rows.groupBy("cell").agg(F.count(F.lit(1)).alias("n"))
        sizes, _ = common.stored(spark, sizes, "cells")
        big = sizes.where((F.col("n") > 2 * SHARD) & ~F.endswith("cell", F.lit("!")))
        if depth == 6 or big.isEmpty():
            return rows if finished is None else finished.unionByName(rows)
        small = rows.join(big, "cell", "left_anti").select("id", "cell", "vec")
        finished = small if finished is None else finished.unionByName(small)
        # The sample: about FIT vectors of each cell, by hash of their id.
        sample = rows.join(big, "cell").where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) / float(1 << 30) * F.col("n") < FIT).select("id", "cell", "vec", "n")

        def centres(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("id")
            x = unit(_stack(pdf["vec"]))
            middle = x.mean(0)
            tight = float(np.linalg.norm(middle)) >= TIGHT
            c = middle[None] if tight else fit_centres(x, int(min(FAN, max(2 * overlap, -(-int(pdf["n"].iloc[0]) * overlap // SHARD)))))
            return pd.DataFrame({"cell": [pdf["cell"].iloc[0]], "centres": [c.ravel().tolist()]})

        fitted, _ = common.stored(spark, map_groups(sample, ["cell"], centres, "cell string, centres array<double>"), "centres")

        def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: dict[str, np.ndarray] = {}
            for batch in batches:
                ids, cells, vecs, flat = (batch.column(i) for i in range(4))
                x = unit(_stack(vecs))
                names = cells.to_pylist()
                at, to = [], []
                for name in dict.fromkeys(names):
                    own = np.flatnonzero([c == name for c in names])
                    if name not in held:
                        if len(held) > 64:
                            held.clear()
                        held[name] = np.array(flat[int(own[0])].as_py()).reshape(-1, x.shape[1])
                    s = x[own] @ held[name].T
                    k = min(overlap, s.shape[1])
                    best = np.argsort(-s, axis=1, kind="stable")[:, :k]
                    for col in range(k):
                        at += own.tolist()
                        to += [f"{name}/{j}" if s.shape[1] > 1 else f"{name}!" for j in best[:, col].tolist()]
                take = pa.array(at, pa.int64())
                yield pa.RecordBatch.from_arrays([ids.take(take), pa.array(to, pa.string()), vecs.take(take)], ["id", "cell", "vec"])

        again = map_arrow(rows.select("id", "cell", "vec").join(fitted, "cell").select("id", "cell", "vec", "centres"), split, rows.select("id", "cell", "vec").schema)
        rows, _ = common.stored(spark, again, "dealt")
        depth += 1


def _linked(spark: SparkSession, dealt: DataFrame, least: float, beam: int | None) -> DataFrame:
    """id, links, root: for each vector and task, the weight of vectors that it links there, and a vector that it is connected to. Without a beam, blocks
    are compared in full instead of searched.

    A vector's cells go with it, and a pair counts in the first cell that both are in. A cell in one block is one task; of larger cells, every two blocks are."""
    cells = dealt.groupBy("id").agg(F.sort_array(F.collect_set("cell")).alias("cells"))
    sizes = dealt.groupBy("cell").agg(F.count(F.lit(1)).alias("n"))
    rows = dealt.select("id", "cell", "vec", "weight").join(cells, "id").join(sizes, "cell")
    blocks = F.ceil(F.col("n") / BLOCK)
    rows = rows.withColumn("block", F.pmod(F.xxhash64("id"), blocks)).withColumn("blocks", blocks)
    rows, _ = common.stored(spark, rows.select("id", "cell", "vec", "weight", "cells", "block", "blocks"), "blocks")

    def neighbours(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id")
        ids = pdf["id"].to_numpy()
        lists = graph(unit(_stack(pdf["vec"])))
        return pd.DataFrame({"id": ids, "near": [ids[row[row >= 0]].tolist() for row in lists]})

    if beam is None:
        rows = rows.withColumn("near", F.array().cast("array<long>"))
    else:
        lists = map_groups(rows, ["cell", "block"], neighbours, "id long, near array<long>")
        united, _ = common.stored(spark, lists.groupBy("id").agg(F.array_distinct(F.flatten(F.collect_list("near"))).alias("near")), "graph")
        rows = rows.join(united, "id")
    tasks = rows.select("id", "cell", "vec", "weight", "cells", "block", "near", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("other"))
    tasks = tasks.select("id", "cell", "vec", "weight", "cells", "block", "near", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"))

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["block", "id"])
        low, high = int(pdf["low"].iloc[0]), int(pdf["high"].iloc[0])
        cell = pdf["cell"].iloc[0]
        ids, weight, block = pdf["id"].to_numpy(), pdf["weight"].to_numpy(), pdf["block"].to_numpy()
        x = unit(_stack(pdf["vec"]))
        number = {v: i for i, v in enumerate(ids.tolist())}
        base, ask = np.flatnonzero(block == high), np.flatnonzero(block == low)
        place = np.full(len(ids), -1, dtype=np.int64)
        place[base] = np.arange(len(base))
        # The united graph as far as it lies in the block that is searched.
        near = [[j for j in (place[number[v]] for v in pdf["near"].iloc[i] if v in number) if j >= 0] for i in base.tolist()]
        lists = np.full((len(base), max([1, *map(len, near)])), -1, dtype=np.int64)
        for i, js in enumerate(near):
            lists[i, : len(js)] = js
        found = np.zeros((len(ids), len(ids)), dtype=bool)
        for c in range(0, len(ask), 256):
            part = ask[c : c + 256]
            hits = x[part] @ x[base].T >= least if beam is None else search(x[base], lists, x[part], least, beam) if len(base) else False
            found[part[:, None], base[None]] = hits
        found |= found.T
        np.fill_diagonal(found, False)
        # A pair counts in its first common cell.
        first = [set(c[: list(c).index(cell)]) for c in pdf["cells"]]
        if any(first):
            names: dict[str, int] = {}
            earlier = np.zeros((len(ids), max(1, len({c for f in first for c in f}))), dtype=np.float32)
            for i, f in enumerate(first):
                for c in f:
                    earlier[i, names.setdefault(c, len(names))] = 1
            counts = found & ~(earlier @ earlier.T > 0)
        else:
            counts = found
        links = counts @ weight
        forest = common.Forest(len(ids))
        for i, j in zip(*np.nonzero(np.triu(found)), strict=True):
            forest.join(int(i), int(j))
        return pd.DataFrame({"id": ids, "links": links.astype(np.int64), "root": ids[[forest.root(i) for i in range(len(ids))]]})

    return map_groups(tasks, ["cell", "low", "high"], link, "id long, links long, root long")


def near_duplicates(spark: SparkSession, embeddings: DataFrame, least: float = RANGE) -> DataFrame:
    """vec_id, n_links, component_id, kept, recall of every row of embeddings (vec_id, embedding, label); recall is the audit's, the same in all rows.

    Where the index misses too much after TRIES builds, all blocks of a label are compared with each other, which is exact.

    Rows whose label is null, or whose vector is null, empty, zero or holds null or non-finite components, link nothing, and so do rows without a vec_id
    (their component_id and kept are null). Vectors of different length do not compare. Rows that repeat a vec_id are one vector each, but the component
    counts them by that id."""
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("string").alias("label"), F.col("embedding").cast("array<double>").alias("vec"))
    whole = F.col("label").isNotNull() & F.col("vec_id").isNotNull() & (F.size("vec") > 0) & F.forall("vec", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("vec", lambda v: v != 0)
    rows = rows.withColumn("whole", F.coalesce(whole, F.lit(False)))
    # Copies are told by a digest of their components; 0.0 and -0.0 are one value.
    same = F.when(F.col("whole"), F.sha2(F.concat_ws(",", F.col("label"), F.transform("vec", lambda v: (v + F.lit(0.0)).cast("string"))), 256))
    narrow, _ = common.stored(spark, rows.select("vec_id", same.alias("same")), "copies")
    classes, _ = common.stored(spark, narrow.where("same is not null").groupBy("same").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("weight")), "classes")
    vectors = rows.where("whole").withColumn("same", same).join(classes, "same").where("vec_id = id").dropDuplicates(["same"])
    vectors, _ = common.stored(spark, vectors.select(F.xxhash64("same").alias("id"), "id", "same", "weight", "vec", F.concat_ws(":", "label", F.size("vec").cast("string")).alias("cell")).toDF("key", "first_id", "same", "weight", "vec", "cell"), "vectors")

    # The audit: vectors by hash order against all of their label and length, by brute force.
    audit = vectors.orderBy("key").limit(AUDIT).select("key", "vec", "cell").collect()
    by_cell: dict[str, tuple[np.ndarray, np.ndarray]] = {}
    for cell in {r.cell for r in audit}:
        own = [r for r in audit if r.cell == cell]
        by_cell[cell] = np.array([r.key for r in own], dtype=np.int64), unit(np.array([r.vec for r in own]))

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cells, keys, weight = batch.column(1).to_pylist(), batch.column(0).to_numpy(), batch.column(3).to_numpy()
            for cell in {c for c in cells if c in by_cell}:
                own = np.flatnonzero([c == cell for c in cells])
                asked, q = by_cell[cell]
                hit = (q @ unit(_stack(batch.column(2).take(pa.array(own)))).T >= least) & (asked[:, None] != keys[own][None])
                yield pa.RecordBatch.from_arrays([pa.array(asked), pa.array((hit @ weight[own]).astype(np.int64))], ["id", "links"])

    truth = {r.id: r.links for r in map_arrow(vectors.select("key", "cell", "vec", "weight"), exact, "id long, links long").groupBy("id").agg(F.sum("links").alias("links")).collect()}
    keyed = vectors.select(F.col("key").alias("id"), "cell", "vec")
    weights = vectors.select(F.col("key").alias("id"), "weight")
    for attempt in range(TRIES + 1):
        last = attempt == TRIES
        dealt = (keyed if last else _deal(spark, keyed, OVERLAP + attempt)).join(weights, "id")
        linked, _ = common.stored(spark, _linked(spark, dealt, least, None if last else BEAM << attempt), "linked")
        links, _ = common.stored(spark, linked.groupBy("id").agg(F.sum("links").alias("links")), "links")
        got = {r.id: r.links for r in links.where(F.col("id").isin(list(truth))).collect()} if truth else {}
        shares = [min(got.get(k, 0), v) / v for k, v in truth.items() if v]
        recall = sum(shares) / len(shares) if shares else 1.0
        if recall >= LEAST_RECALL:
            break
    parts = common.components(spark, linked.select(F.col("id").alias("a"), F.col("root").alias("b")))
    named = vectors.select(F.col("key").alias("id"), "first_id", "same", "weight").join(links, "id", "left").join(parts, F.col("id") == F.col("node"), "left").select("id", "first_id", "same", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n"), F.coalesce("root", "id").alias("root"))
    named, _ = common.stored(spark, named, "named")
    least_id = named.groupBy("root").agg(F.min("first_id").alias("component"))
    named = named.join(least_id, "root").select("same", "n", "component")
    return narrow.join(named, "same", "left").select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), F.when(F.col("vec_id").isNotNull(), F.coalesce("component", "vec_id")).alias("component_id")).withColumn("kept", F.col("vec_id") == F.col("component_id")).withColumn("recall", F.lit(recall))


def op2_vector_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All rows of embeddings at a cosine of 0.98; what near_duplicates says of nulls, odd vectors, repeated ids and empty tables holds."""
    return near_duplicates(spark, common.read(spark, sf_dir, "embeddings")).drop("recall")


OP2_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
p AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id
  WHERE list_cosine_similarity(a.e, b.e) >= 0.98),
r(a, b) AS (SELECT vec_id, vec_id FROM v UNION SELECT r.a, p.b FROM r JOIN p ON p.a = r.b),
c AS (SELECT a AS vec_id, min(b) AS component_id FROM r GROUP BY a),
n AS (SELECT a AS vec_id, count(*) AS n_links FROM p GROUP BY a)
SELECT c.vec_id, CAST(coalesce(n.n_links, 0) AS BIGINT) AS n_links, c.component_id, c.vec_id = c.component_id AS kept
FROM c LEFT JOIN n USING (vec_id)
"""
