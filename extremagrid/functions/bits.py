"""Bit vectors with rank and select, vectorised over positions."""

from __future__ import annotations

import numpy as np

DIRECTORIES = ("none", "sparse", "dense")
_WORDS = 20  # 32-bit words for one sparse counter: 5 % extra


class RankedBits:
    """Bits, least significant first in 32-bit words, and a rank directory.

    sparse: one 32-bit counter for 20 words (5 % extra). dense: a 32-bit counter for 256 bits and
    eight 8-bit counters inside (37.5 % extra). none: counts on demand.
    """

    def __init__(self, bits: np.ndarray, directory: str = "sparse"):
        if directory not in DIRECTORIES:
            raise ValueError(directory)
        self.n, self.directory, self._running = len(bits), directory, None
        padded = np.zeros(-(-max(1, self.n) // 256) * 256, np.uint8)
        padded[: self.n] = bits
        self.words = np.packbits(padded, bitorder="little").view("<u4")
        counts = np.bitwise_count(self.words).astype(np.int64)
        before = np.concatenate([[0], np.cumsum(counts)])
        self.ones = int(before[-1])
        if directory == "sparse":
            self.super = before[:-1:_WORDS].astype("<u4")
        elif directory == "dense":
            self.super = before[:-1:8].astype("<u4")
            self.sub = (before[:-1] - np.repeat(before[:-1:8], 8)).astype(np.uint8)
        else:
            self.super = np.zeros(0, "<u4")

    def __getitem__(self, at):
        at = np.asarray(at)
        return (self.words[at >> 5] >> (at & 31).astype(np.uint32) & np.uint32(1)).astype(np.uint8)

    def rank1(self, at) -> np.ndarray:
        """Ones at positions 0 to `at`, inclusive; rank1(-1) is 0."""
        end = np.asarray(at, np.int64) + 1
        word, rest = end >> 5, end & 31
        padded = np.append(self.words, np.uint32(0))
        tail = np.bitwise_count(padded[word] & ((np.uint64(1) << rest.astype(np.uint64)) - np.uint64(1)).astype(np.uint32)).astype(np.int64)
        if self.directory == "dense":
            full = word >= len(self.words)
            w = np.minimum(word, len(self.words) - 1)
            found = self.super[w >> 3].astype(np.int64) + self.sub[w] + tail
            return np.where(full, self.ones, found)
        if self.directory == "none" or end.size > len(self.words):  # so many positions repay one pass over all words
            return self._before()[word] + tail
        block = np.minimum(word // _WORDS, len(self.super) - 1)
        w = block[..., None] * _WORDS + np.arange(_WORDS + 1)
        inner = np.where(w < word[..., None], np.bitwise_count(padded[np.minimum(w, len(padded) - 1)]), 0)
        return self.super[block].astype(np.int64) + inner.sum(-1, dtype=np.int64) + tail

    def _before(self) -> np.ndarray:
        """Ones before each word, and all at the end; kept in memory only."""
        if self._running is None:
            self._running = np.concatenate([[0], np.cumsum(np.bitwise_count(self.words).astype(np.int64))])
        return self._running

    def rank0(self, at) -> np.ndarray:
        return np.asarray(at, np.int64) + 1 - self.rank1(at)

    def select1(self, j) -> np.ndarray:
        """Position of the j-th one, from 1."""
        before = self._before()[1:]
        j = np.asarray(j, np.int64)
        word = np.searchsorted(before, j)
        inner = np.unpackbits(self.words[word].reshape(-1, 1).view(np.uint8), axis=1, bitorder="little").cumsum(1)
        rest = j - np.where(word > 0, before[word - 1], 0)
        return word * 32 + (inner < rest.reshape(-1, 1)).sum(1).reshape(j.shape)

    def extra_bits(self) -> int:
        return {"none": 0, "sparse": 32 * len(self.super), "dense": 96 * len(self.super)}[self.directory]

    def to_bytes(self) -> bytes:
        head = np.array([DIRECTORIES.index(self.directory), self.n], "<u4").tobytes()
        sub = self.sub.tobytes() if self.directory == "dense" else b""
        return head + self.words.tobytes() + self.super.tobytes() + sub

    @classmethod
    def from_bytes(cls, data: bytes) -> "RankedBits":
        kind, n = np.frombuffer(data, "<u4", 2).tolist()
        self = cls.__new__(cls)
        self.n, self.directory, self._running = n, DIRECTORIES[kind], None
        words = -(-max(1, n) // 256) * 8
        self.words = np.frombuffer(data, "<u4", words, 8)
        self.ones = int(np.bitwise_count(self.words).sum(dtype=np.int64))
        counters = {"none": 0, "sparse": -(-words // _WORDS), "dense": words // 8}[self.directory]
        self.super = np.frombuffer(data, "<u4", counters, 8 + 4 * words)
        if self.directory == "dense":
            self.sub = np.frombuffer(data, np.uint8, words, 8 + 4 * (words + counters))
        return self

    def byte_length(self) -> int:
        return 8 + 4 * len(self.words) + 4 * len(self.super) + (len(self.words) if self.directory == "dense" else 0)
