"""Minimal perfect hash index over document keys.

Levels of bit arrays: a key sits at the first level where its hashed position is its own; its slot is the number of set bits before it.
A slot keeps a 32-bit fingerprint of its key, so that a foreign key is refused (but for one in 2^32), and where the key's ids are."""

from __future__ import annotations

import io

import numpy as np

from .common import mix

LEVELS_MAX = 64


def _hash(keys: np.ndarray, seed: int) -> np.ndarray:
    return mix(mix(keys.astype(np.int64).view(np.uint64) ^ np.uint64(0xA0761D6478BD642F)) + np.uint64(seed * 0xE7037ED1A0B428DB & (1 << 64) - 1))


def fingerprint(keys: np.ndarray) -> np.ndarray:
    return (_hash(keys, 9999) >> np.uint64(32)).astype(np.uint32)


class PerfectHash:
    """Built from distinct keys (64-bit integers); slot() maps each of them to its own number below their count, -1 where no level has it."""

    def __init__(self, keys: np.ndarray, bits_per_key: float = 2.0):
        self.words: list[np.ndarray] = []
        self.sizes: list[int] = []
        left = np.asarray(keys, dtype=np.int64)
        while len(left):
            if len(self.sizes) >= LEVELS_MAX:
                raise ValueError("keys are not distinct")
            size = max(64, int(bits_per_key * len(left)) + 63 & ~63)
            at = (_hash(left, len(self.sizes)) % np.uint64(size)).astype(np.int64)
            alone = np.bincount(at, minlength=size)[at] == 1
            bits = np.zeros(size, dtype=np.uint8)
            bits[at[alone]] = 1
            self.words.append(np.packbits(bits, bitorder="little").view("<u8"))
            self.sizes.append(size)
            left = left[~alone]
        self._ranks()

    def _ranks(self) -> None:
        counts = [np.bitwise_count(w).astype(np.int64) for w in self.words]
        base, self.before = 0, []
        for c in counts:
            self.before.append(base + np.concatenate([[0], np.cumsum(c)[:-1]]) if len(c) else c)
            base += int(c.sum())
        self.count = base

    def slot(self, keys: np.ndarray) -> np.ndarray:
        keys = np.asarray(keys, dtype=np.int64)
        out = np.full(len(keys), -1, dtype=np.int64)
        open_ = np.arange(len(keys))
        for level, (words, size, before) in enumerate(zip(self.words, self.sizes, self.before, strict=True)):
            at = _hash(keys[open_], level) % np.uint64(size)
            word, bit = words[(at >> np.uint64(6)).astype(np.int64)], at & np.uint64(63)
            hit = (word >> bit) & np.uint64(1) == 1
            below = np.bitwise_count(word & ((np.uint64(1) << bit) - np.uint64(1))).astype(np.int64)
            out[open_[hit]] = (before[(at >> np.uint64(6)).astype(np.int64)] + below)[hit]
            open_ = open_[~hit]
        return out


class KeyIndex:
    """Of one shard: key -> place of its first document and how many documents share it, in constant time."""

    def __init__(self, keys: np.ndarray, valid: np.ndarray, starts: np.ndarray, lengths: np.ndarray):
        """keys in file order, equal ones side by side; valid is false for null keys, which have no entry."""
        known = np.flatnonzero(valid)
        first, count = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
        if len(known):
            new = np.concatenate([[True], keys[known][1:] != keys[known][:-1]])
            first = known[new]
            count = np.diff(np.concatenate([np.flatnonzero(new), [len(known)]]))
        self.hash = PerfectHash(keys[first])
        slot = self.hash.slot(keys[first])
        self.fingerprints = np.zeros(len(first), dtype=np.uint32)
        self.starts, self.lengths, self.counts, self.ordinals = (np.zeros(len(first), dtype=np.int64) for _ in range(4))
        self.fingerprints[slot] = fingerprint(keys[first])
        self.starts[slot], self.lengths[slot], self.counts[slot], self.ordinals[slot] = starts[first], lengths[first], count, first

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key, -1 for a key that is not in the shard."""
        slot = self.hash.slot(keys)
        if not len(self.fingerprints):
            return np.full(len(slot), -1, dtype=np.int64)
        return np.where((slot >= 0) & (self.fingerprints[np.maximum(slot, 0)] == fingerprint(np.asarray(keys, dtype=np.int64))), slot, -1)

    def dump(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, sizes=np.array(self.hash.sizes, dtype=np.int64), words=np.concatenate([*self.hash.words, np.zeros(0, "<u8")]), fingerprints=self.fingerprints, starts=self.starts, lengths=self.lengths, counts=self.counts, ordinals=self.ordinals)
        return out.getvalue()

    @classmethod
    def load(cls, data: bytes) -> KeyIndex:
        self = cls.__new__(cls)
        with np.load(io.BytesIO(data)) as z:
            self.hash = PerfectHash.__new__(PerfectHash)
            self.hash.sizes = z["sizes"].tolist()
            edges = np.concatenate([[0], np.cumsum(z["sizes"] // 64)])
            self.hash.words = [z["words"][a:b] for a, b in zip(edges, edges[1:], strict=False)]
            self.hash._ranks()
            self.fingerprints, self.starts, self.lengths, self.counts, self.ordinals = (z[k] for k in ("fingerprints", "starts", "lengths", "counts", "ordinals"))
        return self
