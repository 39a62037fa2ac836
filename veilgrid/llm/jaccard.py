"""N-gram Jaccard join by prefix tree, for groups of near copies.

Every document is the set of its word shingles in one global order: by hash, those that many documents have last. Sets that are similar enough share a
shingle among their first ones, so sets meet in runs of equal leading shingles. A pair is a candidate when it shares as many leading shingles as the
threshold implies. Candidates are verified in tries: sets that begin alike share a path and with it the overlap counted so far, and a
subtree is left when its remaining length cannot reach the threshold.

A set takes part only while it can still have a partner: for sizes of each class that it meets in runs, it must meet them in as many runs as a similar
set of that size shares leading shingles with it. These are counts of each set, not of pairs, so what meets by chance goes before any pair is made.

Groups of any size stay linear: sets are first verified against a few others of their runs, then components against the largest ones that they meet, and
only what is left against all. A pair inside a component adds nothing to it."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import map_arrow
from . import common

#: Fixed values of the contract: words of a shingle, and the threshold in hundredths.
SHINGLE, NEEDED = 5, 75
#: The order of shingles: those that many sets have come last. A shingle is frequent if tasks saw it FREQUENT times, counting where one had it LOCAL times
#: at once; MOST_FREQUENT are told apart at most. All three only shape the order; any order gives the same result.
FREQUENT, LOCAL, MOST_FREQUENT = 3, 2, 1_000_000
_FLUSH = 2_500_000
#: Sets of a run that others meet at first, how many of those a set is verified against, the runs by which a set is met then (its least ones by hash), and
#: the share of them that such a pair has in common. What is missed so is found later.
HUBS, TRIED, SKETCH, LIKELY = 6, 3, 12, 0.5
#: Candidates that one trie takes, about.
TRIE_SETS = 512
#: Classes of sizes: the growth from one to the next, and how many lie on either side of a size that similar sets can have (the rounding of both included).
CLASS = np.log(1.03)
REACH = int(-np.log(NEEDED / 100) / CLASS) + 2
#: Sets that are named and broadcast rather than joined, at most.
BROADCAST_ROWS = 500_000


#: Odd factors of a shingle's words; another number for each length of a text that is shorter.
_FACTORS = common.mix(np.arange(1, 65, dtype=np.uint64)) | np.uint64(1)


def text_sets(texts: pa.Array, shingle: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text of a column, ascending, one text after the other, and how many each has. A text with fewer words is one shingle."""
    words, n = common.hashed_words(texts)
    begins = np.cumsum(n) - n
    whole = n >= shingle
    sums = np.zeros(max(0, len(words) - shingle + 1), dtype=np.uint64)
    for i in range(shingle):
        sums += words[i : len(sums) + i] * _FACTORS[i]
    inside = np.repeat(begins + n - shingle, n)[: len(sums)] >= np.arange(len(sums))  # the last word is of the same text
    size = np.where(whole, n - shingle + 1, n > 0)
    values = np.empty(int(size.sum()), dtype=np.uint64)
    full = np.repeat(whole, size)
    values[full] = sums[inside]
    less = np.flatnonzero(~whole & (n > 0))
    short = np.zeros(len(less), dtype=np.uint64)
    for i in range(shingle - 1):
        has = n[less] > i
        short[has] += words[begins[less[has]] + i] * _FACTORS[i]
    values[~full] = short + _FACTORS[n[less] + shingle]
    values = common.mix(values)
    ends = np.cumsum(size)
    for a, b in zip((ends - size).tolist(), ends.tolist(), strict=True):
        values[a:b].sort()
    fresh = np.concatenate([[True], values[1:] != values[:-1]])[: len(values)]
    fresh[(ends - size)[size > 0]] = True
    upto = np.concatenate([[0], np.cumsum(fresh)])
    return values[fresh], upto[ends] - upto[ends - size]


def text_set(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Distinct shingle hashes of a text, ascending."""
    return text_sets(pa.array([text], pa.large_string()), shingle)[0]


def set_ids(values: np.ndarray, n: np.ndarray) -> np.ndarray:
    """63 bits of each of several sets, one after the other with n values each, that equal sets share (two others with 2^-63); 0 for empty ones."""
    out = np.zeros(len(n), dtype=np.int64)
    some = n > 0
    if some.any():
        at = (np.cumsum(n) - n)[some]
        both = common.mix(np.bitwise_xor.reduceat(common.mix(values), at)) + common.mix(np.add.reduceat(common.mix(values + np.uint64(7)), at) + n[some].astype(np.uint64))
        out[some] = (both >> np.uint64(1)).view(np.int64)
    return out


def set_id(values: np.ndarray) -> int:
    """The id of one set."""
    return int(set_ids(values, np.array([len(values)]))[0])


def column_ids(sids: np.ndarray, n: np.ndarray) -> pa.Array:
    """Ids of sets as a column: null for empty ones."""
    return pa.array(sids, pa.int64(), mask=n == 0)


class Order:
    """The global order: infrequent shingles by hash, then frequent ones by their count."""

    def __init__(self, frequent: np.ndarray, counts: np.ndarray):
        by = np.argsort(frequent)
        self.frequent, self.counts = frequent[by], counts[by]
        # Which leading bits of hashes any frequent shingle has: most shingles need no search.
        self.away = np.uint64(64 - max(8, (4 * len(frequent)).bit_length()))
        self.some = np.zeros(1 << 64 - int(self.away), dtype=bool)
        self.some[self.frequent >> self.away] = True

    def apply(self, values: np.ndarray) -> np.ndarray:
        """Ascending hashes in the global order."""
        return self.apply_all(values, np.array([len(values)]))

    def apply_all(self, values: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Several sets, one after the other with n ascending hashes each, each in the global order."""
        if not len(self.frequent) or not len(values):
            return values
        maybe = np.flatnonzero(self.some[values >> self.away])
        at = np.minimum(np.searchsorted(self.frequent, values[maybe]), len(self.frequent) - 1)
        found = self.frequent[at] == values[maybe]
        late, weight = maybe[found], self.counts[at[found]]
        if not len(late):
            return values
        often = np.zeros(len(values), dtype=bool)
        often[late] = True
        ends = np.cumsum(n)
        upto = np.concatenate([[0], np.cumsum(often)])
        before, own = upto[ends - n], upto[ends] - upto[ends - n]  # frequent ones before each set, and in it
        out = np.empty_like(values)
        # An infrequent one moves forward past the frequent ones of its set before it.
        early = np.flatnonzero(~often)
        out[early - upto[early] + np.repeat(before, n - own)] = values[early]
        rows = np.repeat(np.arange(len(n)), own)
        by = np.lexsort((weight, rows))
        out[np.repeat(ends - own, own) + np.arange(len(late)) - np.repeat(before, own)] = values[late[by]]
        return out


def leading(n: int, needed: int = NEEDED) -> int:
    """How many first shingles a set of n must be found by: one more than it can miss."""
    return n - -(-needed * n // 100) + 1


def least_overlap(n: int, m: int, needed: int = NEEDED) -> int:
    return -(-needed * (n + m) // (100 + needed))


class Trie:
    """Ordered sets as a radix trie; a node knows the sizes below it."""

    def __init__(self, sets: list[np.ndarray]):
        keys = [s.astype(">u8").tobytes() for s in sets]
        self.order = sorted(range(len(sets)), key=keys.__getitem__)
        self.sets = [sets[i] for i in self.order]
        self.sizes = np.array([len(s) for s in self.sets])

    def children(self, low: int, high: int, depth: int) -> Iterator[tuple[int, int]]:
        """Ranges of sets that go on alike at this depth."""
        while low < high:
            token = self.sets[low][depth]
            a, b = low, high - 1
            while a < b:
                mid = (a + b + 1) // 2
                if self.sets[mid][depth] == token:
                    a = mid
                else:
                    b = mid - 1
            yield low, a + 1
            low = a + 1

    def similar(self, probe: np.ndarray, needed: int = NEEDED, first: bool = False) -> list[int]:
        """Numbers of the sets that reach the threshold with the probe (in the same global order); first: one of them is enough."""
        out: list[int] = []
        n = len(probe)
        by = np.argsort(probe)
        ranked = probe[by]
        todo = [(0, len(self.sets), 0, 0, 0)]
        while todo:
            low, high, depth, overlap, passed = todo.pop()
            # The node's own segment: what its first and last set have in common from here on.
            head, last = self.sets[low], self.sets[high - 1]
            m = min(len(head), len(last))
            differ = np.flatnonzero(head[depth:m] != last[depth:m])
            end = depth + int(differ[0]) if len(differ) else m
            small, large = int(self.sizes[low:high].min()), int(self.sizes[low:high].max())
            wanted = least_overlap(n, small, needed)
            alive = True
            while depth < end:
                part = head[depth : min(end, depth + 128)]
                at = np.minimum(np.searchsorted(ranked, part), n - 1)
                hit = ranked[at] == part
                overlap += int(hit.sum())
                if hit.any():
                    passed = int(by[at[hit][-1]]) + 1
                depth += len(part)
                if overlap + min(n - passed, large - depth) < wanted:
                    alive = False
                    break
            if not alive:
                continue
            while low < high and self.sizes[low] == depth:
                if 100 * overlap >= needed * (n + depth - overlap):
                    out.append(self.order[low])
                    if first:
                        return out
                low += 1
            if low < high:
                todo.extend((a, b, depth, overlap, passed) for a, b in self.children(low, high, depth))
        return out


# ---------------------------------------------------------------- steps


def _profile(docs: DataFrame) -> DataFrame:
    """kind 0: doc_id, n, sid of every document (sid null without words); kind 1: shingles (as sid) that several sets of a task have (n)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(kind, ids, n, sid):
            return pa.RecordBatch.from_arrays([pa.array([kind] * len(n), pa.int32()), ids, pa.array(n, pa.int64()), sid], ["kind", "doc_id", "n", "sid"])

        def frequent(held):
            values = np.concatenate(held)
            values.sort()
            at = np.flatnonzero(np.concatenate([[True], values[1:] != values[:-1]]))
            counts = np.diff(np.concatenate([at, [len(values)]]))
            often = counts >= LOCAL
            return out(1, pa.nulls(int(often.sum()), pa.int64()), counts[often], pa.array(values[at[often]].view(np.int64)))

        held, size, seen = [], 0, set()
        for batch in common.chunks(batches):
            values, n = text_sets(batch.column(1))
            sids = set_ids(values, n)
            fresh = _fresh(sids, n, seen)
            held.append(values[np.repeat(fresh, n)])
            size += len(held[-1])
            if size >= _FLUSH:
                yield frequent(held)
                held, size = [], 0
                seen.clear()
            yield out(0, batch.column(0), n, column_ids(sids, n))
        if size:
            yield frequent(held)

    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), run, "kind int, doc_id long, n long, sid long")


def _fresh(sids: np.ndarray, n: np.ndarray, seen: set) -> np.ndarray:
    """Which sets that are not empty come for the first time; their ids join seen."""
    out = np.zeros(len(n), dtype=bool)
    for i, (sid, some) in enumerate(zip(sids.tolist(), (n > 0).tolist(), strict=True)):
        if some and sid not in seen:
            seen.add(sid)
            out[i] = True
    return out


def _leading_rows(docs: DataFrame, order) -> DataFrame:
    """h, sid, n: each set's leading shingles. Copies inside a task give their rows once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks, seen = order.value, set()
        for batch in common.chunks(batches):
            values, n = text_sets(batch.column(0))
            sids = set_ids(values, n)
            if len(seen) >= 200_000:
                seen.clear()
            first = np.where(_fresh(sids, n, seen), leading(n), 0)
            if first.any():
                place = np.arange(len(values)) - np.repeat(np.cumsum(n) - n, n)
                h = ranks.apply_all(values, n)[place < np.repeat(first, n)]
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(np.repeat(sids, first)), pa.array(np.repeat(n.astype(np.int32), first))], ["h", "sid", "n"])

    return map_arrow(docs.select("text").where("text is not null"), run, "h long, sid long, n int")


def size_class(n: np.ndarray) -> np.ndarray:
    return np.rint(np.log(np.maximum(n, 1)) / CLASS).astype(np.int64)


def partner_classes(h: np.ndarray, n: np.ndarray, comp: np.ndarray) -> np.ndarray:
    """For each row of whole runs (sorted by h) bits that say of which size classes, from REACH below its own to REACH above, other components are in its run."""
    run = np.cumsum(np.concatenate([[0], h[1:] != h[:-1]]))
    own = size_class(n)
    wide = int(own.max(initial=0)) + 4 * REACH
    place = run * wide + own + REACH
    by = np.lexsort((comp, place))
    first = np.concatenate([[True], place[by][1:] != place[by][:-1]])
    fresh = first | np.concatenate([[True], comp[by][1:] != comp[by][:-1]])
    kinds = np.add.reduceat(fresh.astype(np.int64), np.flatnonzero(first)) if len(by) else np.zeros(0, dtype=np.int64)
    places, only = place[by][first], comp[by][first]  # classes of a run; the component there, if it is a single one
    out = np.zeros(len(h), dtype=np.int64)
    for k in range(-REACH, REACH + 1):
        at = np.minimum(np.searchsorted(places, place + k), len(places) - 1)
        met = (places[at] == place + k) & ((kinds[at] > 1) | (only[at] != comp))
        out |= met.astype(np.int64) << (k + REACH)
    return out


def wanted_classes(n: np.ndarray) -> np.ndarray:
    """How many leading shingles a similar set of each size class around n (a row for each n) shares with it at least; a large number where none is similar."""
    k = np.arange(-REACH, REACH + 1)
    around = size_class(n)[:, None] + k[None, :]
    # One more at either end than the class has, for the rounding of logarithms.
    low = np.maximum(np.ceil(np.exp((around - 0.5) * CLASS)).astype(np.int64) - 1, -(-NEEDED * n // 100)[:, None])
    high = np.minimum(np.exp((around + 0.5) * CLASS).astype(np.int64) + 1, (100 * n // NEEDED)[:, None])
    wide = np.broadcast_to(n[:, None], low.shape)
    # Upwards to n more is wanted of larger sets, above n of smaller ones, but for the rounding of either bound.
    wanted = np.maximum(1, np.minimum(_needed_shared(wide, np.maximum(low, 1)), _needed_shared(wide, np.maximum(high, 1))) - (high > low))
    return np.where(high >= low, wanted, np.iinfo(np.int32).max)


def _open(rows: DataFrame, names: list[str]) -> DataFrame:
    """The rows (names: h, sid, n, ..., sketch last) of sets that can still have a similar partner, from rows with bits (met) of the size classes that each meets
    in its run. All rows of a set come together; there are as many as it has leading shingles. sketch: whether a row is one of the set's first that stay."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def keep(batch):
            sid, n, met = (batch.column(c).to_numpy() for c in ("sid", "n", "met"))
            edges = np.flatnonzero(np.concatenate([[True], sid[1:] != sid[:-1]]))
            size = np.diff(np.concatenate([edges, [len(sid)]]))
            allowed = np.zeros(len(edges), dtype=np.int64)
            wanted = wanted_classes(n[edges].astype(np.int64))
            for k in range(2 * REACH + 1):
                allowed |= (np.add.reduceat(met >> k & 1, edges) >= wanted[:, k]).astype(np.int64) << k
            goes = (met & np.repeat(allowed, size)) != 0
            kept = batch.select([c for c in names if c != "sketch"]).filter(pa.array(goes))
            if "sketch" not in names:
                return kept
            # Rows come sorted by h in a set, so the first ones that stay are its sketch.
            sid = sid[goes]
            begins = np.concatenate([[True], sid[1:] != sid[:-1]])[: len(sid)]
            place = np.arange(len(sid)) - np.maximum.accumulate(np.where(begins, np.arange(len(sid)), 0))
            return pa.RecordBatch.from_arrays([*kept.columns, pa.array(place < SKETCH)], names)

        rest = None
        for batch in batches:
            if not batch.num_rows:
                continue
            both = pa.Table.from_batches([batch] if rest is None else [rest, batch]).combine_chunks().to_batches()[0]
            sid = both.column("sid").to_numpy()
            last = int(np.searchsorted(sid != sid[-1], False)) if sid[0] == sid[-1] else int(np.flatnonzero(sid[1:] != sid[:-1])[-1]) + 1
            rest = both.slice(last)
            if last:
                yield keep(both.slice(0, last))
        if rest is not None:
            yield keep(rest)

    kinds = {f.name: f.dataType.simpleString() for f in rows.schema} | {"sketch": "boolean"}
    dealt = rows.repartition(common.parts(rows.sparkSession), "sid").sortWithinPartitions("sid", "h")
    return map_arrow(dealt, run, ", ".join(f"{c} {kinds[c]}" for c in names))


def _runs(rows: DataFrame) -> DataFrame:
    """h, sid, n, met: the rows of runs with several sets of like size, each set once. rows come sorted by h in each partition: by one key Spark sorts in radix,
    and only what is not alone is sorted on by sid here."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = None
        for batch in _then_none(batches):
            cols = [x.to_numpy() for x in batch.columns] if batch is not None else None
            if rest is not None:
                cols = rest if cols is None else [np.concatenate([x, y]) for x, y in zip(rest, cols, strict=True)]
            if cols is None or not len(cols[0]):
                continue
            edges = np.flatnonzero(np.concatenate([[True], cols[0][1:] != cols[0][:-1]]))
            cut = int(edges[-1]) if batch is not None else len(cols[0])  # the last run may go on in the next batch
            rest = [x[cut:] for x in cols]
            h, sid, n = (x[:cut] for x in cols)
            if cut:
                same = h[1:] == h[:-1]
                several = np.concatenate([[False], same]) | np.concatenate([same, [False]])
                h, sid, n = h[several], sid[several], n[several]
                by = np.lexsort((sid, h))
                h, sid, n = h[by], sid[by], n[by]
                fresh = np.concatenate([[True], (h[1:] != h[:-1]) | (sid[1:] != sid[:-1])])[: len(h)]
                h, sid, n = h[fresh], sid[fresh], n[fresh]
                met = partner_classes(h, n, sid) if len(h) else h
                goes = met != 0
                if goes.any():
                    yield pa.RecordBatch.from_arrays([pa.array(h[goes]), pa.array(sid[goes]), pa.array(n[goes].astype(np.int32)), pa.array(met[goes])], ["h", "sid", "n", "met"])

    return map_arrow(rows, run, "h long, sid long, n int, met long")


def _apart(rows: DataFrame) -> DataFrame:
    """rows (h, sid, n, comp), sorted by h, of runs with several components, with the size classes (met) that each meets of other ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (h, sid, n, comp), _, mixed in _whole_runs(batches):
            if not mixed.any():
                continue
            h, sid, n, comp = (x[mixed] for x in (h, sid, n, comp))
            met = partner_classes(h, n, comp)
            goes = met != 0
            if goes.any():
                yield pa.RecordBatch.from_arrays([pa.array(h[goes]), pa.array(sid[goes]), pa.array(n[goes].astype(np.int32)), pa.array(comp[goes]), pa.array(met[goes])], ["h", "sid", "n", "comp", "met"])

    return map_arrow(rows, run, "h long, sid long, n int, comp long, met long")


def _whole_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[np.ndarray], np.ndarray, np.ndarray]]:
    """The columns of some whole runs from rows (h, sid, n, comp, ...) sorted by h, where runs begin (and the last ends), and which rows are of runs with
    several components."""
    rest = None
    for batch in _then_none(batches):
        cols = [x.to_numpy() for x in batch.columns] if batch is not None else None
        if rest is not None:
            cols = rest if cols is None else [np.concatenate([x, y]) for x, y in zip(rest, cols, strict=True)]
        if cols is None or not len(cols[0]):
            continue
        h, _, _, comp = cols[:4]
        edges = np.concatenate([[0], np.flatnonzero(h[1:] != h[:-1]) + 1, [len(h)]])
        if batch is not None:  # the last run may go on in the next batch
            rest = [x[edges[-2] :] for x in cols]
            edges = edges[:-1]
        if len(edges) < 2:
            continue
        cols = [x[: edges[-1]] for x in cols]
        h, _, _, comp = cols[:4]
        changes = np.concatenate([[0], (comp[1:] != comp[:-1]) & (h[1:] == h[:-1])])
        yield cols, edges, np.repeat(np.add.reduceat(changes, edges[:-1]) > 0, np.diff(edges))


def _by_run(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[np.ndarray], list[np.ndarray] | None]]:
    """The columns of each run with several components, h last, from rows (h, sid, n, comp, ...) sorted by h. Runs of two, which are most, come together:
    the first rows' columns, then the second ones'."""
    for cols, edges, mixed in _whole_runs(batches):
        h, mixed = cols[0], mixed[edges[:-1]]  # runs inside one component are passed by
        two = mixed & (np.diff(edges) == 2)
        if two.any():
            at = edges[:-1][two]
            yield [*(x[at] for x in cols[1:]), h[at]], [x[at + 1] for x in cols[1:]]
        for k in np.flatnonzero(mixed & ~two).tolist():
            part = slice(int(edges[k]), int(edges[k + 1]))
            yield [*(x[part] for x in cols[1:]), h[part]], None


def _paired(runs: DataFrame) -> DataFrame:
    """a, b, n, m, shared: the first set of each component of a run with a few sets of the run, of like size, and the runs of this partition that they share."""

    def out(held):
        a, b, n, m = (np.concatenate(x) for x in zip(*held, strict=True))
        low, high = np.minimum(a, b), np.maximum(a, b)
        n, m = np.where(a <= b, n, m), np.where(a <= b, m, n)
        by = np.lexsort((high, low))
        low, high, n, m = low[by], high[by], n[by], m[by]
        at = np.flatnonzero(np.concatenate([[True], (low[1:] != low[:-1]) | (high[1:] != high[:-1])]))
        shared = np.diff(np.concatenate([at, [len(low)]]))
        return pa.RecordBatch.from_arrays([pa.array(low[at]), pa.array(high[at]), pa.array(n[at].astype(np.int32)), pa.array(m[at].astype(np.int32)), pa.array(shared.astype(np.int64))], ["a", "b", "n", "m", "shared"])

    def pairs(sid, n, comp):
        rank = common.mix(sid.view(np.uint64))
        by = np.lexsort((rank, comp))
        first = by[np.concatenate([[True], comp[by][1:] != comp[by][:-1]])]
        for top in np.argsort(rank)[:HUBS].tolist():
            x = first[(comp[first] != comp[top]) & (rank[first] > rank[top]) & (np.maximum(n[first], n[top]) * NEEDED <= np.minimum(n[first], n[top]) * 100)]
            if len(x):
                yield sid[x], np.full(len(x), sid[top]), n[x], np.full(len(x), n[top])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for cols, second in _by_run(batches):
            if second is None:
                found = pairs(*cols[:3])
            else:
                like = np.maximum(cols[1], second[1]) * NEEDED <= np.minimum(cols[1], second[1]) * 100
                found = [(cols[0][like], second[0][like], cols[1][like], second[1][like])] if like.any() else []
            for part in found:
                held.append(part)
                size += len(part[0])
                if size >= 300_000:
                    yield out(held)
                    held, size = [], 0
        if held:
            yield out(held)

    return map_arrow(runs, run, "a long, b long, n int, m int, shared long")


def _needed_shared(n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Leading shingles that two sets of these sizes share at least, if they are similar enough: the overlap that is needed, less what can lie behind the
    leading shingles of the one whose last of these comes first."""
    return np.maximum(1, -(-(n + m) * NEEDED // (100 + NEEDED)) - -(-np.maximum(n, m) * NEEDED // 100) + 1)


def _meetings(runs: DataFrame) -> DataFrame:
    """h, comp: the components of each run that has several, each once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def out():
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*held, strict=True)], ["h", "comp"])

        for cols, second in _by_run(batches):
            if second is None:
                comp = np.unique(cols[2])
                held.append((np.full(len(comp), cols[-1][0]), comp))
            else:
                held.append((np.concatenate([cols[-1], cols[-1]]), np.concatenate([cols[2], second[2]])))
            size += len(held[-1][0])
            if size >= 200_000:
                yield out()
                held, size = [], 0
        if held:
            yield out()

    return map_arrow(runs, run, "h long, comp long")


def _crossing(runs: DataFrame, largest: bool) -> DataFrame:
    """a, b, wanted, shared: pairs of components that meet in runs (largest: each with the run's largest only), with how many runs of this partition they
    share and how many in all the sets of a similar pair among them must (from the components' sizes lo and hi). Rows (h, comp, size, comp, lo, hi, size,
    support) sorted by h, each component once in a run, so what comes out follows components, not their sets."""

    def pairs(a, b):
        """Of two lists of components (comp, lo, hi, size, support each) side by side, those that can hold a similar pair."""
        (ca, la, ha, _, sa), (cb, lb, hb, _, sb) = a, b
        wanted = np.minimum(_needed_shared(la, hb), _needed_shared(ha, lb))
        wanted = np.where((la == ha) & (lb == hb), wanted, np.maximum(1, wanted - 1))
        ok = (ca != cb) & (ha * 100 >= NEEDED * lb) & (hb * 100 >= NEEDED * la) & (np.minimum(sa, sb) >= wanted)
        return np.minimum(ca, cb)[ok], np.maximum(ca, cb)[ok], wanted[ok]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(held):
            a, b, wanted = (np.concatenate(x) for x in zip(*held, strict=True))
            by = np.lexsort((b, a))
            a, b, wanted = a[by], b[by], wanted[by]
            at = np.flatnonzero(np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])]))
            return pa.RecordBatch.from_arrays([pa.array(a[at]), pa.array(b[at]), pa.array(wanted[at]), pa.array(np.diff(np.concatenate([at, [len(a)]])))], ["a", "b", "wanted", "shared"])

        held, size = [], 0
        for cols, second in _by_run(batches):
            wide = [x.astype(np.int64) for x in cols[2:-1]]
            if second is not None:
                found = [pairs(wide, [x.astype(np.int64) for x in second[2:]])]
            else:
                at = np.unique(wide[0], return_index=True)[1]
                own = [x[at] for x in wide]
                if largest:
                    top = int(np.lexsort((own[0], -own[3]))[0])
                    found = [pairs(own, [np.full(len(at), x[top]) for x in own])]
                else:
                    found = (pairs([np.full(len(at) - i - 1, x[i]) for x in own], [x[i + 1 :] for x in own]) for i in range(len(at) - 1))
            for part in found:
                if len(part[0]):
                    held.append(part)
                    size += len(part[0])
                    if size >= 300_000:
                        yield out(held)
                        held, size = [], 0
        if held:
            yield out(held)

    return map_arrow(runs, run, "a long, b long, wanted long, shared long")


def _then_none(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch | None]:
    """The batches, then None."""
    yield from batches
    yield None


def _small(spark: SparkSession, df: DataFrame, label: str) -> DataFrame:
    """df, stored and counted, as the side of a join that is broadcast where its rows are few, so that the other side need not be shuffled."""
    df, _ = common.stored(spark, df, label)
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def _sent_sets(spark: SparkSession, docs: DataFrame, to: DataFrame, known: DataFrame, order) -> DataFrame:
    """to (sid, ...), stored, with the ordered set of each row's sid (items, binary), made again from the text of one document that has it. Sets are neither stored
    nor joined: they go straight from the text to where they are wanted."""
    names = to.columns
    wanted = _small(spark, to.join(known, "sid").select(F.col("first_id").alias("_doc_id"), *names), "wanted")
    texts = docs.select(F.col("doc_id").cast("long").alias("_doc_id"), "text").join(wanted, "_doc_id").select("text", *names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks = order.value
        for batch in common.chunks(batches):
            text, sid = batch.column(0), batch.column("sid").to_numpy()
            # All rows of a document come together; its set is made once.
            other = np.concatenate([[True], ~pc.fill_null(pc.equal(text[1:], text[:-1]), False).to_numpy(zero_copy_only=False)])
            values, n = text_sets(text.filter(pa.array(other)))
            which = np.cumsum(other) - 1
            right = (n[which] > 0) & (set_ids(values, n)[which] == sid)  # rows may share an id and not the text
            at = np.concatenate([[0], np.cumsum(n)]) * 8
            sets = pa.Array.from_buffers(pa.large_binary(), len(n), [None, pa.py_buffer(at.astype(np.int64)), pa.py_buffer(ranks.apply_all(values, n))])
            rows = batch.select(names).filter(pa.array(right))
            yield pa.RecordBatch.from_arrays([*rows.columns, sets.take(pa.array(which[right])).cast(pa.binary())], [*names, "items"])

    return map_arrow(texts, run, T.StructType([*to.schema.fields, T.StructField("items", T.BinaryType())]))


def _verified(spark: SparkSession, docs: DataFrame, pairs: DataFrame, known: DataFrame, order) -> DataFrame:
    """a, b: the candidate pairs that reach the threshold. Candidates of one probe meet in a trie; a probe with many of them has several tasks."""
    many = pairs.groupBy("a").agg(F.count(F.lit(1)).alias("k"))
    dealt = pairs.join(many, "a").select("a", F.pmod(F.xxhash64("b"), F.ceil(F.col("k") / TRIE_SETS)).alias("salt"), "b")
    found = dealt.select(F.col("b").alias("sid"), "a", "salt", F.lit(1).alias("role"))
    probes = dealt.select("a", "salt").distinct().select(F.col("a").alias("sid"), "a", "salt", F.lit(0).alias("role"))
    rows = _sent_sets(spark, docs, probes.unionByName(found), known, order).select("a", "salt", "role", F.col("sid").alias("b"), "items")
    rows = rows.repartition(common.parts(spark), "a", "salt").sortWithinPartitions("a", "salt", "role", "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, probe, names, sets_, size = None, None, [], [], 0

        def settle():
            hits = [names[i] for i in Trie(sets_).similar(probe)] if sets_ and probe is not None else []
            names.clear()
            sets_.clear()
            return pa.RecordBatch.from_arrays([pa.array([key[0]] * len(hits), pa.int64()), pa.array(hits, pa.int64())], ["a", "b"])

        for batch in common.chunks(batches, "items"):
            for a, salt, role, b, items in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if (a, salt) != key:
                    if names:
                        yield settle()
                    key, probe, size = (a, salt), None, 0
                values = np.frombuffer(items, dtype=np.uint64)
                if role == 0:
                    probe = values
                    continue
                if names and names[-1] == b:
                    continue
                names.append(b)
                sets_.append(values)
                size += len(values)
                if size > 1_500_000:
                    yield settle()
                    size = 0
        if names:
            yield settle()

    return map_arrow(rows, run, "a long, b long")


def _met(spark: SparkSession, docs: DataFrame, cross: DataFrame, members: DataFrame, sizes: DataFrame, known: DataFrame, order, done: DataFrame | None) -> tuple[DataFrame, DataFrame]:
    """Links (a, b) between the components of each pair (a, b) of cross, one link of each set that has any, and the pairs that were looked at with their
    sizes, so that they need not be looked at again (done) while both are the same. members: the sets that can still have a partner elsewhere.

    The larger component's sets make tries of TRIE_SETS at most; the other's sets pass by, one after the other."""
    named = cross.join(sizes.toDF("a", "na"), "a").join(sizes.toDF("b", "nb"), "b")
    if done is not None:
        named = named.join(done, ["a", "b", "na", "nb"], "left_anti")
    members = members.select("sid", "comp")
    swap = (F.col("nb") > F.col("na")) | ((F.col("nb") == F.col("na")) & (F.col("b") < F.col("a")))
    named, _ = common.stored(spark, named.select("a", "b", "na", "nb", F.when(swap, F.col("b")).otherwise(F.col("a")).alias("base"), F.when(swap, F.col("a")).otherwise(F.col("b")).alias("other"), F.ceil(F.greatest("na", "nb") / TRIE_SETS).alias("blocks")), "meetings")
    bases = named.select("base", "blocks").distinct().join(members, F.col("base") == F.col("comp")).select("base", F.pmod(F.xxhash64("sid"), F.col("blocks")).alias("block"), F.lit(0).alias("role"), "sid")
    probes = named.join(members, F.col("other") == F.col("comp")).select("base", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("block"), F.lit(1).alias("role"), "sid")
    rows = bases.unionByName(probes)
    rows = _sent_sets(spark, docs, rows, known, order).select("base", "block", "role", "sid", "items").repartition(common.parts(spark), "base", "block").sortWithinPartitions("base", "block", "role", "sid")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, names, sets_, trie = None, [], [], None
        for batch in common.chunks(batches, "items"):
            out = []
            for base, block, role, sid, items in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if (base, block) != key:
                    key, names, sets_, trie = (base, block), [], [], None
                values = np.frombuffer(items, dtype=np.uint64)
                if role == 0:
                    names.append(sid)
                    sets_.append(values)
                    continue
                if not sets_:
                    continue
                trie = trie or Trie(sets_)
                hits = trie.similar(values, first=True)
                if hits:
                    out.append((sid, names[hits[0]]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out, strict=True)], ["a", "b"])

    return common.stored(spark, map_arrow(rows, run, "a long, b long"), "links")[0], named.select("a", "b", "na", "nb")


def _grouped(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, sid, root, component_id of every row of docs: its set (null without words), the least set of its component, the least document there."""
    before = common.made()
    profile, profile_path = common.stored(spark, _profile(docs), "profile")
    listed = profile.where("kind = 0")
    often = profile.where("kind = 1").groupBy("sid").agg(F.sum("n").alias("n")).where(F.col("n") >= FREQUENT).orderBy(F.desc("n"), "sid").limit(MOST_FREQUENT).toArrow()
    order = spark.sparkContext.broadcast(Order(often.column("sid").to_numpy().view(np.uint64), often.column("n").to_numpy()))
    known, _ = common.stored(spark, listed.where("sid is not null and doc_id is not null").groupBy("sid").agg(F.min("doc_id").alias("first_id")), "known")

    def by_run(rows: DataFrame) -> DataFrame:
        return rows.repartition(common.parts(spark), "h").sortWithinPartitions("h")

    runs, _ = common.stored(spark, _open(_runs(by_run(_leading_rows(docs.where("doc_id is not null"), order))), ["h", "sid", "n", "sketch"]), "runs")
    common.release(spark)

    shared = F.sum("shared").alias("shared")
    # First sets with sets: of each the few pairs that share most, and that share as much as similar sets mostly do.
    star = _paired(by_run(runs.where("sketch").select("h", "sid", "n", F.col("sid").alias("comp")))).groupBy("a", "b").agg(F.min("n").alias("n"), F.min("m").alias("m"), shared)
    likely = star.where(F.col("shared") >= LIKELY * F.least(F.lit(SKETCH), (1 - NEEDED / 100) * F.least("n", "m"))).withColumn("x", F.explode(F.array("a", "b")))
    best = likely.groupBy("x").agg(F.slice(F.sort_array(F.collect_list(F.struct("shared", "a", "b")), asc=False), 1, TRIED).alias("p"))
    pairs, _ = common.stored(spark, best.select(F.explode("p").alias("p")).select("p.a", "p.b").distinct(), "pairs")
    links, _ = common.stored(spark, _verified(spark, docs, pairs, known, order), "links")
    common.release(spark)
    done = None
    # Then components that share runs: each with the largest ones it meets, and what is left then with all that it meets.
    for largest in (True, False):
        parts = common.components(spark, links)
        sizes, _ = common.stored(spark, known.join(parts, known.sid == parts.node, "left").groupBy(F.coalesce("root", "sid").alias("comp")).agg(F.count(F.lit(1)).alias("size")), "sizes")
        apart = _apart(by_run(runs.join(parts, runs.sid == parts.node, "left").select("h", "sid", "n", F.coalesce("root", "sid").alias("comp"))))
        runs, _ = common.stored(spark, _open(apart, ["h", "sid", "n", "comp"]), "open")
        members, _ = common.stored(spark, runs.select("sid", "n", "comp").distinct(), "members")
        runs, of = runs.select("h", "sid", "n"), runs
        spread = members.groupBy("comp").agg(F.min("n").alias("lo"), F.max("n").alias("hi")).join(sizes, "comp")
        meetings, _ = common.stored(spark, _meetings(by_run(of)), "met")
        about = _small(spark, meetings.groupBy("comp").agg(F.count(F.lit(1)).alias("support")).join(spread, "comp"), "about")
        cross = _crossing(by_run(meetings.join(about, "comp").select("h", F.col("comp").alias("sid"), F.col("size").alias("n"), "comp", "lo", "hi", "size", "support")), largest).groupBy("a", "b").agg(F.min("wanted").alias("wanted"), shared).where("shared >= wanted").select("a", "b")
        more, done = _met(spark, docs, cross, members, sizes, known, order, done)
        links = links.union(more)
        common.release(spark)
    parts = common.components(spark, links)
    named = known.join(parts, known.sid == parts.node, "left").select("sid", "first_id", F.coalesce("root", "sid").alias("root"))
    least = named.groupBy("root").agg(F.min("first_id").alias("component_id"))
    named, named_path = common.stored(spark, named.join(least, "root").select("sid", "root", "component_id"), "named")
    common.drop_since(spark, before, profile_path, named_path)
    return listed.join(named, "sid", "left").select("doc_id", F.col("n").alias("n_shingles"), "sid", "root", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))


def groups(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of docs (doc_id, text); its other columns, whatever their names, take no part.

    component_id is the least doc_id reachable by links. A null or empty text, or one of white space, has an empty set and is its own component. Rows that share a
    doc_id share a component where their texts do; repeated rows are all returned. Texts of any length are taken whole. Sets exactly at the threshold link.
    A null doc_id names no document: its row has a null component_id and links nothing. An empty table gives an empty one."""
    return _grouped(spark, docs).select("doc_id", "n_shingles", "component_id")


def op9_jaccard_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """groups() over the whole of documents; edge cases as there."""
    return groups(spark, common.read(spark, sf_dir, "documents"))


def _with_sets(rows: DataFrame) -> DataFrame:
    """rows with the set of their text (_veilgrid_set, null without words)."""
    names = rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.chunks(batches):
            values, n = text_sets(batch.column("text"))
            yield pa.RecordBatch.from_arrays([*batch.columns, column_ids(set_ids(values, n), n)], [*names, "_veilgrid_set"])

    return map_arrow(rows, run, T.StructType([*rows.schema.fields, T.StructField("_veilgrid_set", T.LongType())]))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of docs for each group: the one with the least doc_id. Rows without an id and rows without words stay. Where an id is repeated, rows of
    different groups all stay; of rows with equal id and equal set the one whose text comes first does. All columns are kept as they are."""
    found, _ = common.stored(spark, _grouped(spark, docs).where("doc_id is not null"), "grouped")
    once = found.groupBy("doc_id").agg(F.count(F.lit(1)).alias("k"))
    first = found.where("sid is not null").groupBy("root").agg(F.min(F.struct("doc_id", "sid")).alias("x")).select("x.doc_id", "x.sid")
    stays = first.unionByName(found.where("sid is null").select("doc_id", "sid")).distinct()
    named, _ = common.stored(spark, stays.join(once, "doc_id"), "kept")
    # What goes is far less than what stays: as a broadcast it leaves the texts where they are.
    goes = _small(spark, found.select("doc_id").distinct().join(named.where("k = 1").select("doc_id"), "doc_id", "left_anti").select(F.col("doc_id").alias("_veilgrid_doc")), "gone")
    kept = docs.where("doc_id is not null").join(goes, F.col("doc_id") == F.col("_veilgrid_doc"), "left_anti")
    twice = named.where("k > 1").select(F.col("doc_id").alias("_veilgrid_doc"), F.col("sid").alias("_veilgrid_sid"))
    repeated = _small(spark, twice.select("_veilgrid_doc").distinct(), "repeated")
    again = _with_sets(docs.join(repeated, F.col("doc_id") == F.col("_veilgrid_doc"), "left_semi"))
    again = again.join(twice, (F.col("doc_id") == F.col("_veilgrid_doc")) & F.col("_veilgrid_set").eqNullSafe(F.col("_veilgrid_sid")), "left_semi")
    row = F.row_number().over(Window.partitionBy("doc_id", "_veilgrid_set").orderBy("text", F.xxhash64(*[c for c in docs.columns if c != "text"])))
    again = again.withColumn("_veilgrid_row", row).where("_veilgrid_row = 1 or _veilgrid_set is null")
    return kept.unionByName(again.select(*docs.columns)).unionByName(docs.where("doc_id is null")).select(*docs.columns)
