"""Shared pieces of the training-data operators: tables, shared scratch space, word and shingle hashing, connected components."""

from __future__ import annotations

import atexit
import gc
import re
import tempfile
import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import map_arrow, trim  # noqa: F401

#: Characters of text that one Python step handles together; bounds a worker's memory whatever Spark's batch size is.
CHUNK_CHARS = 2_000_000
#: Bytes of an Arrow batch that Spark sends to Python or takes from it in the operators' own steps, about.
BATCH_BYTES = 8_000_000
#: Edges that one task joins to components.
ONE_TASK_EDGES = 500_000
_OWN_DIR: list[str] = []
_SCRATCH: dict[str, SparkSession] = {}


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir); a temporary one only where the session names none, as in local tests."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    if not _OWN_DIR:
        _OWN_DIR.append("file://" + tempfile.mkdtemp(prefix="veilgrid-"))
    return _OWN_DIR[0]


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path in the shared folder, removed when the driver ends."""
    path = f"{shared_dir(spark)}/veilgrid-{label}-{uuid.uuid4().hex}"
    if not _SCRATCH:
        atexit.register(lambda: [drop(s, p) for p, s in list(_SCRATCH.items())])
    _SCRATCH[path] = spark
    return path


def drop(spark: SparkSession, path: str) -> None:
    """Remove a path through Spark's own file system layer."""
    try:
        jvm = spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    except Exception:  # noqa: BLE001  the session may have ended; what is left is scratch
        pass
    _SCRATCH.pop(path, None)


@contextmanager
def small_batches(spark: SparkSession):
    """Arrow batches of about BATCH_BYTES for what runs meanwhile, unless the session asks for smaller ones: Python and Spark each hold a whole batch of every
    task, and packed rows would fill Spark's default of 64 MB. Work does not depend on where batches end."""
    name, old = "spark.sql.execution.arrow.maxBytesPerBatch", spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch()
    if 0 < old <= BATCH_BYTES:
        yield
        return
    spark.conf.set(name, str(BATCH_BYTES))
    try:
        yield
    finally:
        spark.conf.set(name, str(old))


def stored(spark: SparkSession, df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """Write df as a table in the shared folder and read it back: cuts lineage, survives lost executors."""
    path = scratch(spark, label)
    with small_batches(spark):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def drop_since(spark: SparkSession, before: set[str], *keep: str) -> None:
    """Remove the scratch tables made since, but for those that are still read."""
    for path in set(_SCRATCH) - before - set(keep):
        drop(spark, path)


def made() -> set[str]:
    """The scratch tables there are."""
    return set(_SCRATCH)


def release(spark: SparkSession) -> None:
    """Let Spark remove the shuffle files behind what has been stored: it does so when the driver collects garbage, which may be long after. The first
    collection frees the plans, the second what only they held."""
    for _ in range(2):
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.3)


def parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def chunks(batches: Iterator[pa.RecordBatch], column: str = "text") -> Iterator[pa.RecordBatch]:
    """Slices of record batches of about CHUNK_CHARS bytes of the column; a longer single text comes alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
        part = np.cumsum(sizes) // CHUNK_CHARS
        edges = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:], strict=False):
            yield batch.slice(a, b - a)
        del batch  # before the next one is read


@contextmanager
def no_collection():
    """Without the cyclic collector, which would walk large caches again and again while many small objects are made (none of them in cycles)."""
    on = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if on:
            gc.enable()


# ---------------------------------------------------------------- words

#: Fixed values of the contracts: words are runs of anything but these six ASCII characters, which are what bytes.split() splits on.
_ASCII_UPPER_TO_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def words_of(text: str | None) -> list[bytes]:
    """Words of a text with A-Z in lower case, as UTF-8."""
    return [] if text is None else text.encode("utf-8", "replace").translate(_ASCII_UPPER_TO_LOWER).split()


def word_hashes(words: list[bytes]) -> np.ndarray:
    """64 bits of each word; hashing again is faster than looking up in a table that outgrows the cache."""
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), dtype=np.uint64, count=len(words))


#: Which bytes belong to a word. Bytes of a word that are hashed as eight at once; a longer word goes through the library.
_IN_WORD = bytes(WORD.fullmatch(bytes([x])) is not None for x in range(256))
_EIGHTS = 64
_FIRST_BYTES = np.array([(1 << 8 * k) - 1 for k in range(9)], dtype=np.uint64)


def hashed_words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """64 bits of each word of a column of texts, as words_of() tells words, one text after the other, and how many each text has (null: none).

    Works on the column's bytes, with no object for a word. Not the hashes of word_hashes()."""
    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    _, places, data = texts.buffers()
    edges = np.frombuffer(places, dtype=np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else np.zeros(1, dtype=np.int64)
    size = int(edges[-1] - edges[0])
    held = (data.slice(int(edges[0]), size).to_pybytes() if size else b"").translate(_ASCII_UPPER_TO_LOWER) + bytes(8)
    edges = edges - edges[0]
    inside = np.frombuffer(held.translate(_IN_WORD), dtype=bool, count=size)
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    for ends, at in ((first, edges[:-1]), (last, edges[1:] - 1)):  # no word goes on in the next text
        at = at[(at >= 0) & (at < size)]
        ends[at] = inside[at]
    begins = np.flatnonzero(first)
    long = np.flatnonzero(last) + 1 - begins
    eights = np.ndarray((size + 1,), dtype="<u8", buffer=held, strides=(1,))
    start = long.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    out = mix(start + mix((eights[begins] & _FIRST_BYTES[np.minimum(long, 8)]) + np.uint64(1)))
    which = np.flatnonzero(long > 8)
    for k in range(8, _EIGHTS, 8):
        if not len(which):
            break
        left = long[which] - k
        part = eights[begins[which] + k] & _FIRST_BYTES[np.minimum(left, 8)]
        out[which] = mix(out[which] + mix(part + np.uint64(k + 1)))
        which = which[left > 8]
    for i in np.flatnonzero(long > _EIGHTS).tolist():
        out[i] = xxhash.xxh3_64_intdigest(held[begins[i] : begins[i] + long[i]])
    return out, np.diff(np.searchsorted(begins, edges))


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, so that neighbouring values spread."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def shingle_hashes(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of each window of k words; the whole sequence as one window when it is shorter, nothing when it is empty."""
    n = len(hashes)
    if not n:
        return hashes
    k = min(k, n)
    out = np.full(n - k + 1, k, dtype=np.uint64)
    for i in range(k):
        out = (out * np.uint64(0x100000001B3)) ^ mix(hashes[i : n - k + 1 + i] + np.uint64(i))
    return mix(out)


# ---------------------------------------------------------------- links


class Forest:
    """Union-find over 0..n-1 that keeps the least index as root."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.root(a), self.root(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


def components(spark: SparkSession, edges: DataFrame, one_task: int | None = None) -> DataFrame:
    """edges (a, b) of longs -> (node, root): the least node of each connected component, for every node with an edge.

    Up to ONE_TASK_EDGES edges (counted) one task joins them in a forest. Beyond, alternating large-star and small-star rounds; each is a partial aggregate and a join whose large keys Spark can split, and
    each round's edges are a table in the shared folder, so neither links nor components ever reach the driver."""
    edges = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    edges, path = stored(spark, edges, "edges")
    if edges.count() <= (ONE_TASK_EDGES if one_task is None else one_task):

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
            if not held:
                return
            a, b = (np.concatenate(x) for x in zip(*held, strict=True))
            nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
            forest = Forest(len(nodes))
            for x, y in zip(at[: len(a)].tolist(), at[len(a) :].tolist(), strict=True):
                forest.join(x, y)
            yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(nodes[[forest.root(x) for x in range(len(nodes))]])], ["node", "root"])

        return stored(spark, map_arrow(edges.coalesce(1), run, "node long, root long"), "components")[0]
    seen = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(least, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.a", "e.b").where("a <> b").distinct()
        new, new_path = stored(spark, small, "edges")
        now = new.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        drop(spark, path)
        edges, path = new, new_path
        if tuple(now) == seen:
            break
        seen = tuple(now)
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
