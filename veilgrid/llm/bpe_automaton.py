"""BPE encoding and decoding through a deterministic automaton over tokens.

The merges are compiled one after the other. Before any merge the automaton accepts every sequence of single bytes: one
state for each byte, with an arc to each other. The gadget for the merge (u, v) -> w clones state v into a new state w (the
out-arcs of v as they are at that step), adds an arc to w wherever there is one to u (the in-arcs of u as they are at that
step), and cuts the arc from u to v. After the last merge the automaton accepts exactly the correct tokenizations: the
state after a prefix is its last token, and a word's tokenization is the only path whose labels spell it.

Clones are copy-on-write: a state names the state it was cloned from and the step; cut arcs are kept with their step. So the
table has one entry for each merge instead of tens of millions of arcs, and arc lookups that were resolved are remembered."""

from __future__ import annotations

import hashlib
import json
import re
import sys
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import map_arrow
from . import common

#: The pre-split rule of the byte-level tokenizer, as the tokenizers library has it.
PRE_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
NEVER = 1 << 60
HERE = -1
if array("I").itemsize != 4 or sys.byteorder != "little":
    raise ImportError("needs 32-bit little-endian integers")
#: Bounds of what a worker remembers (words, resolved arcs); they hold no results.
WORDS, ARCS = 400_000, 500_000


def byte_alphabet() -> dict[str, int]:
    """The printable stand-ins of the 256 bytes in byte-level vocabularies: printable Latin-1 stays, the rest moves above U+0100."""
    keep = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {chr(b): b for b in keep}
    rest = [b for b in range(256) if b not in set(keep)]
    return out | {chr(256 + i): b for i, b in enumerate(rest)}


class TokenAutomaton:
    def __init__(self, tokens: dict[bytes, int], merges: list[tuple[bytes, bytes]]):
        size = max(tokens.values()) + 1
        self.label: list[bytes] = [b""] * size
        for token, i in tokens.items():
            self.label[i] = token
        self.cloned_from, self.enters_like, self.step = [-1] * size, [-1] * size, [-1] * size
        self.cut: dict[int, int] = {}
        # The spelling table: a node maps a byte to the next node, and HERE to the token that ends in it.
        self.spell: dict = {}
        for token, i in tokens.items():
            if len(token) == 1:
                self._spell(token, i)
        for k, (u, v) in enumerate(merges):
            self._gadget(k, tokens[u], tokens[v], tokens[u + v])
        self.arcs: dict[int, bool] = {}

    def _spell(self, token: bytes, state: int) -> None:
        node = self.spell
        for b in token:
            node = node.setdefault(b, {})
        node[HERE] = state

    def _gadget(self, k: int, u: int, v: int, w: int) -> None:
        if self.step[w] >= 0 or len(self.label[w]) < 2:
            raise ValueError("each merge must make a new token")
        self.cloned_from[w], self.enters_like[w], self.step[w] = v, u, k
        self.cut[u << 32 | v] = k
        self._spell(self.label[w], w)

    def arc(self, x: int, y: int) -> bool:
        """Whether token y may follow token x."""
        key = x << 32 | y
        known = self.arcs.get(key)
        if known is None:
            known = self._resolve(x, y)
            if len(self.arcs) >= ARCS:
                self.arcs.clear()
            self.arcs[key] = known
        return known

    def _resolve(self, x: int, y: int) -> bool:
        # An arc of a clone is missing if it was cut from the original before the clone was made. A target that enters like another
        # one also misses what is cut in the very step that made it: in u u u the left pair merges.
        until, cut, step = NEVER, self.cut, self.step
        while x >= 0:
            target, by = y, NEVER
            while target >= 0:
                k = cut.get(x << 32 | target)
                if k is not None and k < until and k <= by:
                    return False
                target, by = self.enters_like[target], step[target]
            x, until = self.cloned_from[x], step[x]
        return True

    def encode(self, word: bytes) -> list[int]:
        """The labels of the path that spells the word. A path to a position is the tokenization of that prefix, so there is one at most: try the
        longest label that an arc allows, and step back from positions that lead nowhere, each of which is visited once."""
        n, spell, arcs = len(word), self.spell, self.arcs
        out: list[int] = []
        open_: list[tuple[int, list]] = []
        dead: set[int] = set()
        at = 0
        while at < n:
            node, found, end = spell, [], at
            for b in word[at:] if at else word:
                node = node.get(b)
                if node is None:
                    break
                end += 1
                token = node.get(HERE)
                if token is not None:
                    found.append((token, end))
            while True:
                while found:
                    token, end = found.pop()
                    if end in dead:
                        continue
                    if out:
                        key = out[-1] << 32 | token
                        allowed = arcs.get(key)
                        if allowed is None:
                            allowed = self.arc(out[-1], token)
                        if not allowed:
                            continue
                    open_.append((at, found))
                    out.append(token)
                    at = end
                    break
                else:
                    dead.add(at)
                    if not open_:
                        raise ValueError("a byte of the word is not in the vocabulary")
                    at, found = open_.pop()
                    out.pop()
                    continue
                break
        return out


class _Remembered(dict):
    """What make() gave for recent keys, in two generations."""

    def __init__(self, make):
        super().__init__()
        self.make, self.old = make, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        if len(self) >= WORDS:
            self.old = dict(self)
            self.clear()
        if len(key) <= 64:
            self[key] = value
        return value


class AutomatonTokenizer:
    """A byte-level tokenizer file as an automaton with its pre-split rule; ids as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            file = json.load(f)
        alphabet = byte_alphabet()
        spell = lambda s: bytes(alphabet[c] for c in s)
        added = {t["content"]: t["id"] for t in file["added_tokens"]}
        tokens = {spell(t): i for t, i in file["model"]["vocab"].items() if t not in added}
        merges = [tuple(map(spell, m if isinstance(m, list) else m.split(" "))) for m in file["model"]["merges"]]
        self.automaton = TokenAutomaton(tokens, merges)
        labels = self.automaton.label
        for content, i in added.items():
            labels.extend([b""] * (i + 1 - len(labels)))
            labels[i] = content.encode()
        self.added = added
        self.special = re.compile("|".join(re.escape(s) for s in sorted(added, key=len, reverse=True))) if added else None
        self.split = regex.compile(PRE_SPLIT).findall
        self.uneven = re.compile(r" \s|\s |^\s|\s$").search
        self.words = _Remembered(lambda w: array("I", self.automaton.encode(w.encode())).tobytes())
        self.pieces = _Remembered(self._by_rule)
        self.spaced = _Remembered(self._after_space)

    def _after_space(self, piece: str) -> bytes:
        # Latin letters alone are one word of the rule. Others are split, and a word of letters behind the space is looked up as such.
        if piece.isalpha() and max(piece) < "\u0250":
            return array("I", self.automaton.encode(b" " + piece.encode())).tobytes()
        first, *rest = self.split(" " + piece)
        bare = first[1:]
        own = self.spaced[bare] if bare.isalpha() and max(bare) < "\u0250" else self.words[first]
        return own + b"".join(map(self.words.__getitem__, rest))

    def _by_rule(self, text: str) -> bytes:
        return b"".join(map(self.words.__getitem__, self.split(text)))

    def _plain(self, text: str) -> bytes:
        if not text:
            return b""
        if self.uneven(text):
            return self._by_rule(text)
        # A single space between other characters always begins a piece of the rule, so texts can be cut there first.
        first, *rest = text.split(" ")
        return self.pieces[first] + b"".join(map(self.spaced.__getitem__, rest))

    def encode(self, text: str) -> bytes:
        if self.special is None or not self.special.search(text):
            return self._plain(text)
        out, at = [], 0
        for m in self.special.finditer(text):
            out += [self._plain(text[at : m.start()]), self.added[m.group()].to_bytes(4, "little")]
            at = m.end()
        return b"".join([*out, self._plain(text[at:])])

    def decode(self, ids: bytes) -> str:
        """Emit the label of each arc; bytes that are no UTF-8 become U+FFFD."""
        return b"".join(map(self.automaton.label.__getitem__, np.frombuffer(ids, dtype="<u4").tolist())).decode("utf-8", "replace")


_LOADED: dict[str, AutomatonTokenizer] = {}


def tokenizer(path: str) -> AutomatonTokenizer:
    if path not in _LOADED:
        _LOADED[path] = AutomatonTokenizer(path)
    return _LOADED[path]


def encode(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each row of docs: id_col, ids (binary, little-endian unsigned 32-bit). A null text counts as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = tokenizer(path)
        for batch in common.chunks(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([one.encode(t or "") for t in batch.column(1).to_pylist()], pa.binary())], ["id", "ids"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_arrow(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"id {kind}, ids binary").withColumnRenamed("id", id_col)


def decode(encoded: DataFrame, path: str, id_col: str = "doc_id") -> DataFrame:
    """id_col and ids -> id_col, text. Null ids give an empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = tokenizer(path)
        for batch in common.chunks(batches, "ids"):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([one.decode(b or b"") for b in batch.column(1).to_pylist()], pa.string())], ["id", "text"])

    kind = encoded.schema[id_col].dataType.simpleString()
    return map_arrow(encoded.select(F.col(id_col).alias("id"), "ids"), run, f"id {kind}, text string").withColumnRenamed("id", id_col)


def digests(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every document, encoded and decoded in one pass over the texts.

    A null text is an empty one; an empty one has no tokens and the digest of nothing; rows with equal or null doc_id each have a row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = tokenizer(path)
        for batch in common.chunks(batches):
            n, a, b = [], [], []
            with common.no_collection():
                for text in batch.column(1).to_pylist():
                    ids = one.encode(text or "")
                    n.append(len(ids) // 4)
                    a.append(hashlib.sha256(ids).hexdigest())
                    b.append(hashlib.sha256(one.decode(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(a), pa.array(b)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return map_arrow(docs.select("doc_id", "text"), run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op1_bpe_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    """digests() over the whole of documents; null, empty and repeated rows as there. Only doc_id and text are read, so other columns cannot clash."""
    from veilgrid import _tokenizer_assets

    return digests(common.read(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
