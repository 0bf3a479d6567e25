"""Split-level codes: variable-length integers with direct access.

A number's lowest bits stand in the first level; a mark says whether it goes on. Numbers
that do stand in the next level in the same order, so the rank of the marks gives their place.
"""

from __future__ import annotations

import numpy as np

from .bits import RankedBits

#: Share of a rank directory on the marks.
OVERHEAD = 0.05


def bit_lengths(values: np.ndarray) -> np.ndarray:
    """Bits of each number; 0 has one."""
    v = np.asarray(values, np.uint64).copy()
    out = np.ones(len(v), np.int64)
    for shift in (32, 16, 8, 4, 2, 1):
        big = v >> np.uint64(shift) > 0
        out[big] += shift
        v[big] >>= np.uint64(shift)
    return out


def histogram(values: np.ndarray) -> dict[int, int]:
    lengths, counts = np.unique(bit_lengths(values), return_counts=True)
    return dict(zip(lengths.tolist(), counts.tolist()))


def slc_cost(hist: dict[int, int], widths: list[int], overhead: float = OVERHEAD) -> float:
    """Bits of numbers with these bit lengths in levels of these widths, with marks and their directory."""
    longer = lambda p: sum(c for b, c in hist.items() if b > p)
    total, at = 0.0, 0
    for k, w in enumerate(widths):
        total += w * (longer(at) if at else sum(hist.values()))
        if k + 1 < len(widths):
            total += (1 + overhead) * (longer(at) if at else sum(hist.values()))
        at += w
    return total


def slc_widths(hist: dict[int, int], max_levels: int | None = 3, overhead: float = OVERHEAD) -> list[int]:
    """Widths of least cost with at most `max_levels` levels (None: any number). Ties: fewer levels, then a narrower last one."""
    if not hist:
        return []
    top = max(hist)
    longer = [sum(c for b, c in hist.items() if b > p) for p in range(top + 1)]
    longer[0] = sum(hist.values())
    most = min(top, max_levels or top)
    best: list[list[tuple[float, list[int]] | None]] = [[None] * (top + 1) for _ in range(most + 1)]
    best[0][0] = (0.0, [])
    for used in range(1, most + 1):
        for end in range(1, top + 1):
            for start in range(end):
                if (prior := best[used - 1][start]) is None:
                    continue
                cost = prior[0] + (end - start) * longer[start] + ((1 + overhead) * longer[start] if end < top else 0)
                if best[used][end] is None or cost < best[used][end][0]:
                    best[used][end] = (cost, prior[1] + [end - start])
    return min((b for row in best[1:] if (b := row[top])), key=lambda b: b[0])[1]


def pack(values: np.ndarray, width: int) -> np.ndarray:
    """64-bit words that hold `values` in `width` bits each, and a spare word."""
    n = len(values)
    bits = (values.reshape(-1, 1) >> np.arange(width, dtype=np.uint64) & np.uint64(1)).astype(np.uint8).reshape(-1)
    padded = np.zeros((-(-(n * width) // 64) + 1) * 64, np.uint8)
    padded[: n * width] = bits
    return np.packbits(padded, bitorder="little").view("<u8")


def unpack(words: np.ndarray, width: int, at: np.ndarray) -> np.ndarray:
    pos = at.astype(np.int64) * width
    word, shift = pos >> 6, (pos & 63).astype(np.uint64)
    low = words[word] >> shift
    high = np.where(shift > 0, words[np.minimum(word + 1, len(words) - 1)] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
    mask = np.uint64((1 << width) - 1)
    return (low | high) & mask


class SplitCodes:
    def __init__(self, values: np.ndarray, max_levels: int | None = 3, widths: list[int] | None = None, directory: str = "sparse"):
        values = np.asarray(values, np.uint64)
        self.n = len(values)
        self.widths = widths or slc_widths(histogram(values), max_levels) if self.n else []
        self.levels: list[np.ndarray] = []
        self.marks: list[RankedBits] = []
        self.counts: list[int] = []
        for k, width in enumerate(self.widths):
            self.counts.append(len(values))
            self.levels.append(pack(values, width))
            if k + 1 < len(self.widths):
                rest = values >> np.uint64(width)
                self.marks.append(RankedBits((rest > 0).astype(np.uint8), directory))
                values = rest[rest > 0]

    def get(self, at: np.ndarray) -> np.ndarray:
        """The numbers at these positions."""
        at = np.asarray(at, np.int64)
        out = np.zeros(len(at), np.uint64)
        lane, shift = np.arange(len(at)), 0
        for k, width in enumerate(self.widths):
            out[lane] |= unpack(self.levels[k], width, at) << np.uint64(shift)
            if k + 1 == len(self.widths) or not len(lane):
                break
            more = self.marks[k][at] == 1
            at = self.marks[k].rank1(at[more]) - 1
            lane, shift = lane[more], shift + width
        return out.astype(np.int64)

    def decode(self) -> np.ndarray:
        return self.get(np.arange(self.n))

    def bits(self) -> int:
        return sum(w * c for w, c in zip(self.widths, self.counts)) + sum(m.n + m.extra_bits() for m in self.marks)

    def byte_length(self) -> int:
        return 8 + 8 * len(self.widths) + 8 * sum(len(words) for words in self.levels) + sum(m.byte_length() for m in self.marks)

    def to_bytes(self) -> bytes:
        head = np.array([self.n, len(self.widths), *self.widths, *self.counts], "<u4").tobytes()
        out = [head]
        for k, words in enumerate(self.levels):
            out.append(words.tobytes())
            if k < len(self.marks):
                out.append(self.marks[k].to_bytes())
        return b"".join(out)

    @classmethod
    def from_bytes(cls, data: bytes) -> "SplitCodes":
        self = cls.__new__(cls)
        self.n, levels = np.frombuffer(data, "<u4", 2).tolist()
        sizes = np.frombuffer(data, "<u4", 2 * levels, 8).tolist()
        self.widths, self.counts, self.levels, self.marks = sizes[:levels], sizes[levels:], [], []
        at = 8 + 8 * levels
        for k, (width, count) in enumerate(zip(self.widths, self.counts)):
            words = -(-(count * width) // 64) + 1
            self.levels.append(np.frombuffer(data, "<u8", words, at))
            at += 8 * words
            if k + 1 < levels:
                mark = RankedBits.from_bytes(data[at:])
                self.marks.append(mark)
                at += mark.byte_length()
        return self


#: Stands first in the bytes of LevelCodes; no code stream is so long.
BY_LEVEL = 0xFFFFFFFF


class LevelCodes:
    """Split-level codes of a sequence in consecutive parts (a tree's levels), each with widths of its own."""

    def __init__(self, parts: list[SplitCodes]):
        self.parts = parts
        self.starts = np.concatenate([[0], np.cumsum([p.n for p in parts])]).astype(np.int64)
        self.n = int(self.starts[-1])

    def get(self, at: np.ndarray) -> np.ndarray:
        """The numbers at these positions."""
        at = np.asarray(at, np.int64)
        out, part = np.zeros(len(at), np.int64), np.searchsorted(self.starts, at, "right") - 1
        for k in np.unique(part).tolist():
            here = part == k
            out[here] = self.parts[k].get(at[here] - self.starts[k])
        return out

    def decode(self) -> np.ndarray:
        return np.concatenate([p.decode() for p in self.parts]) if self.parts else np.zeros(0, np.int64)

    def bits(self) -> int:
        return sum(p.bits() for p in self.parts)

    def byte_length(self) -> int:
        return 8 + 4 * len(self.parts) + sum(p.byte_length() for p in self.parts)

    def to_bytes(self) -> bytes:
        blobs = [p.to_bytes() for p in self.parts]
        return np.array([BY_LEVEL, len(blobs), *map(len, blobs)], "<u4").tobytes() + b"".join(blobs)

    @classmethod
    def from_bytes(cls, data: bytes) -> "LevelCodes":
        count = int(np.frombuffer(data, "<u4", 1, 4)[0])
        ends = 8 + 4 * count + np.concatenate([[0], np.cumsum(np.frombuffer(data, "<u4", count, 8).astype(np.int64))])
        return cls([SplitCodes.from_bytes(data[a:b]) for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())])


def codes_of(data: bytes) -> "SplitCodes | LevelCodes":
    """The codes in these bytes, whichever they are."""
    return (LevelCodes if np.frombuffer(data, "<u4", 1)[0] == BY_LEVEL else SplitCodes).from_bytes(data)
