"""Token ids as flat binary shards in ascending key order, with a minimal perfect hash index beside them, and the way back.

A shard is two files: `.ids` holds nothing but ids (little-endian, 16 bits where the vocabulary allows, else 32), one document after the other;
`.idx` holds the keys and lengths in file order and the KeyIndex. Shards are range partitions of the keys, so the concatenation of shards by
number is the whole sequence."""

from __future__ import annotations

import io
import itertools
import os
import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..session import map_arrow
from . import common, store
from .bpe_automaton import byte_alphabet
from .keyed_index import KeyIndex

#: Runs and pieces that a worker remembers, about; it holds no results.
REMEMBERED = 500_000
#: The pre-split rule of word-end BPE for lower-case Latin-1 text.
PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-z\xaa\xb5\xba\xdf-\xf6\xf8-\xff]+|[0-9\xb2\xb3\xb9\xbc-\xbe]|[^\x09-\x0d\x20\x85\xa0a-z\xaa\xb5\xba\xdf-\xf6\xf8-\xff0-9\xb2\xb3\xb9\xbc-\xbe]+").findall


class _Remembered(dict):
    """What make() gave for recent keys, in two generations."""

    def __init__(self, make, bound: int):
        super().__init__()
        self.make, self.bound, self.old = make, bound, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        if len(self) >= self.bound:
            self.old = dict(self)
            self.clear()
        if len(key) <= 64:
            self[key] = value
        return value


class PieceEncoder:
    """Encodes with the tokenizers library, each distinct run of non-white characters once, for word-end BPE that drops white space.

    Such a tokenizer never joins across white space, so the ids of a text are those of its runs one after the other. A Latin-1 run without a special
    token's string is cut into the pieces of the pre-split rule here, and the library's model encodes each distinct piece; any other run goes through the
    whole library. special_as_text: special tokens' strings are ordinary text."""

    def __init__(self, path: str, special_as_text: bool = False, remembered: int = REMEMBERED):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.lib = Tokenizer.from_file(path)
        self.lib.no_truncation()
        self.lib.no_padding()
        self.lib.encode_special_tokens = special_as_text
        self.tokenize = self.lib.model.tokenize
        self.specials = [t.content.encode() for t in self.lib.get_added_tokens_decoder().values()]
        self.width = 2 if max(self.lib.get_vocab().values()) < 1 << 16 else 4
        self.code = "H" if self.width == 2 else "I"
        self.stand_ins = {b: c for c, b in byte_alphabet().items()}
        self.pieces = _Remembered(self._piece, remembered)
        self.runs = _Remembered(self._run, remembered)

    def _piece(self, piece: str) -> bytes:
        plain = piece.isascii() and piece.isprintable()
        return array(self.code, [t.id for t in self.tokenize(piece if plain else piece.encode().decode("latin-1").translate(self.stand_ins))]).tobytes()

    def _run(self, run: bytes) -> bytes:
        if run.isalpha():  # ASCII letters alone
            return self.pieces[run.lower().decode()]
        text = run.decode()
        if max(text) < "\u0100" and not (b"<|" in run and any(s in run for s in self.specials)):
            split = PIECES(text.lower())
            return self.pieces[split[0]] if len(split) == 1 else b"".join(map(self.pieces.__getitem__, split))
        return array(self.code, self.lib.encode(text, add_special_tokens=False).ids).tobytes()

    def encode(self, texts: list[bytes | None]) -> list[bytes]:
        """Packed ids of each text (UTF-8), self.width bytes each."""
        ids = self.runs.__getitem__
        with common.no_collection():
            return [b"".join(map(ids, t.split())) if t else b"" for t in texts]


_ENCODERS: dict[tuple, PieceEncoder] = {}


def encoder(path: str, special_as_text: bool, remembered: int = REMEMBERED) -> PieceEncoder:
    key = path, special_as_text, remembered
    if key not in _ENCODERS:
        _ENCODERS[key] = PieceEncoder(*key)
    return _ENCODERS[key]


MANIFEST = T.StructType([T.StructField("shard", T.LongType()), T.StructField("ids_file", T.StringType()), T.StructField("index_file", T.StringType()), T.StructField("n_docs", T.LongType()), T.StructField("n_ids", T.LongType()), T.StructField("width", T.IntegerType()), T.StructField("first_key", T.LongType()), T.StructField("last_key", T.LongType()), T.StructField("keys", T.ArrayType(T.LongType()))])


def write(spark: SparkSession, docs: DataFrame, path: str, end_id: int, folder: str, special_as_text: bool = False, indexed: bool = True, ordered: bool = True, shards: int | None = None, remembered: int = REMEMBERED) -> DataFrame:
    """Write docs (doc_id, text) as shards into folder, end_id after each document; returns the manifest, one row for each shard.

    Order: doc_id ascending, null ones first, equal ones by text, so the files do not depend on how docs were dealt. A null text is empty: end_id alone.
    Documents stream through; of a shard only keys and lengths stay in memory. indexed: without it only the flat ids are written, and the manifest lists
    the keys of each shard. ordered: without it documents stay as they are dealt, and nothing is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = encoder(path, special_as_text, remembered)
        end = end_id.to_bytes(one.width, "little")
        keys, lengths, index_file, ids_file = [], [], None, None
        parts = common.chunks(batches)
        first = next(parts, None)
        if first is None:
            return
        with store.writing(folder, ".ids") as (f, ids_file):
            for batch in itertools.chain([first], parts):
                for ids in one.encode(batch.column(1).cast(pa.binary()).to_pylist()):
                    f.write(ids)
                    f.write(end)
                    lengths.append(len(ids) // one.width + 1)
                keys.append(batch.column(0))
        keys = pa.chunked_array(keys)
        lengths = np.array(lengths, dtype=np.int64)
        if indexed:
            valid = np.asarray(keys.is_valid())
            filled = keys.fill_null(0).to_numpy()
            with store.writing(folder, ".idx") as (f, index_file):
                head = io.BytesIO()
                np.savez(head, keys=filled, valid=valid, lengths=lengths)
                index = KeyIndex(filled, valid, np.cumsum(lengths) - lengths, lengths).dump()
                f.write(len(head.getvalue()).to_bytes(8, "little") + head.getvalue() + index)
        yield pa.RecordBatch.from_pylist([{"shard": TaskContext.get().partitionId(), "ids_file": ids_file, "index_file": index_file, "n_docs": len(lengths), "n_ids": int(lengths.sum()), "width": one.width, "first_key": pc.min(keys).as_py(), "last_key": pc.max(keys).as_py(), "keys": None if indexed else keys.to_pylist()}], schema=pa.schema([("shard", pa.int64()), ("ids_file", pa.string()), ("index_file", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("width", pa.int32()), ("first_key", pa.int64()), ("last_key", pa.int64()), ("keys", pa.list_(pa.int64()))]))

    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    if ordered:
        dealt = dealt.repartitionByRange(shards or common.parts(spark), "doc_id").sortWithinPartitions("doc_id", "text")
    return common.stored(spark, map_arrow(dealt, run, MANIFEST), "manifest")[0]


def placed(manifest: DataFrame) -> DataFrame:
    """The manifest with base: ids in all shards before. One narrow row for each file."""
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    return manifest.withColumn("base", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).cast("long"))


def read_back(spark: SparkSession, manifest: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, read from the shards: each key goes through the index to its ids, and its
    fingerprint must agree. The crc is over ids as little-endian unsigned 32-bit integers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                with store.reading(row["index_file"]) as f:
                    head = f.read(int.from_bytes(f.read(8), "little"))
                    index = KeyIndex.load(f.read())
                with np.load(io.BytesIO(head)) as z:
                    keys, valid, lengths = z["keys"], z["valid"], z["lengths"]
                starts = np.cumsum(lengths) - lengths
                slot = index.find(keys)
                known = np.flatnonzero(valid)
                if (slot[known] < 0).any():
                    raise ValueError(f"{row['index_file']}: a key is not in its own index")
                # The entry leads to the first document of its key; equal keys follow it.
                first = index.ordinals[slot[known]]
                at = starts.copy()
                at[known] = index.starts[slot[known]] + starts[known] - starts[first]
                kind, out = f"<u{row['width']}", []
                with store.reading(row["ids_file"]) as f:
                    for a, n in zip(at.tolist(), lengths.tolist(), strict=True):
                        if f.tell() != a * row["width"]:
                            f.seek(a * row["width"])
                        out.append(zlib.crc32(np.frombuffer(f.read(n * row["width"]), dtype=kind).astype("<u4").tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64(), mask=~valid), pa.array(at + row["base"], pa.int64()), pa.array(lengths, pa.int64()), pa.array(out, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    rows = placed(manifest).repartition(common.parts(spark), "shard")
    return map_arrow(rows, run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def lookup(spark: SparkSession, manifest: DataFrame, keys: DataFrame) -> DataFrame:
    """keys (doc_id) -> doc_id, ids (array) of the first document with that key; a key that no shard has gives no row.

    A key goes to the one shard whose range holds it (the ranges, one for each file, are all that the driver gathers); there its slot, checked by
    fingerprint and stored key, leads to its ids."""
    ranges = sorted((r.last_key, r.shard) for r in manifest.where("last_key is not null").select("last_key", "shard").collect())
    tops, names = np.array([r[0] for r in ranges], dtype=np.int64), np.array([r[1] for r in ranges], dtype=np.int64)

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = np.searchsorted(tops, batch.column(0).to_numpy())
            inside = at < len(tops)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(inside)), pa.array(names[at[inside]], pa.int64())], ["key", "shard"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                with store.reading(row["index_file"]) as f:
                    head = f.read(int.from_bytes(f.read(8), "little"))
                    index = KeyIndex.load(f.read())
                with np.load(io.BytesIO(head)) as z:
                    stored_keys = z["keys"]
                wanted = np.array(row["asked"], dtype=np.int64)
                slot = index.find(wanted)
                with store.reading(row["ids_file"]) as f:
                    for key, s in zip(wanted[slot >= 0].tolist(), slot[slot >= 0].tolist(), strict=True):
                        if stored_keys[index.ordinals[s]] == key:
                            f.seek(int(index.starts[s]) * row["width"])
                            ids = np.frombuffer(f.read(int(index.lengths[s]) * row["width"]), dtype=f"<u{row['width']}")
                            yield pa.RecordBatch.from_arrays([pa.array([key], pa.int64()), pa.array([ids.astype(np.int64).tolist()], pa.list_(pa.int64()))], ["doc_id", "ids"])

    asked = map_arrow(keys.select("doc_id").where("doc_id is not null").distinct(), route, "key long, shard long")
    blocks = asked.groupBy("shard", (F.xxhash64("key") % 64).alias("block")).agg(F.collect_list("key").alias("asked"))
    return map_arrow(blocks.join(manifest, "shard"), run, "doc_id long, ids array<long>")


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """write() of the whole of documents, then read_back(); null texts and equal or null ids as in write()."""
    from veilgrid import _tokenizer_assets

    manifest = write(spark, common.read(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), 1, common.scratch(spark, "shards"))
    return read_back(spark, manifest)
