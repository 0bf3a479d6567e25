"""The extrema tree of one square block, in numpy: build, read, search.

Nodes are kept level by level, children in row-major order after their parent's order.
shape: a bit for every node above the last level, 1 where the block is mixed. maxima: gaps to
the parent's maximum of all nodes below the root. minima: gaps for mixed nodes.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..functions.bits import RankedBits
from ..functions.splitcodes import LevelCodes, SplitCodes, codes_of

#: What a minimum's gap is counted from: the parent's minimum, the own maximum, or that less one.
MIN_BASES = ("parent", "own", "own_minus_one")
#: Cells of the windows that are searched in one walk.
FRONT_CELLS = 1 << 20


@dataclass(frozen=True)
class Codec:
    """Options of the encoding."""

    directory: str = "sparse"
    max_levels: int | None = 3
    min_base: str = "parent"
    packed: bool = False  # one level of fixed width instead of split-level codes
    code_scope: str = "component"  # one code stream for all levels of a component, or one for each ("level")
    max_widths: tuple[int, ...] | None = None  # widths for all tiles, in place of each one's best
    min_widths: tuple[int, ...] | None = None


def pyramids(matrix: np.ndarray, fanouts: tuple[int, ...]) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Maxima and minima of all blocks, root first, cells last."""
    high, low = [matrix], [matrix]
    for k in reversed(fanouts):
        n = high[0].shape[0] // k
        high.insert(0, high[0].reshape(n, k, n, k).max((1, 3)))
        low.insert(0, low[0].reshape(n, k, n, k).min((1, 3)))
    return high, low


def children(rows: np.ndarray, cols: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Block coordinates of all children, in level order."""
    step = np.arange(k)
    r = np.repeat(rows * k, k * k) + np.tile(np.repeat(step, k), len(rows))
    c = np.repeat(cols * k, k * k) + np.tile(np.tile(step, k), len(cols))
    return r, c


def sequences(matrix: np.ndarray, fanouts: tuple[int, ...], min_base: str = "parent") -> dict:
    """shape, maxima, minima (gaps), by level: starts of levels in maxima, ones before each level."""
    high, low = pyramids(matrix, fanouts)
    vmax, vmin = int(high[0][0, 0]), int(low[0][0, 0])
    shape, maxima, minima, starts, ones = [], [], [], [], []
    rows = cols = np.zeros(int(vmax != vmin), np.int64)
    count = marked = 0
    for level, k in enumerate(fanouts):
        starts.append(count)
        ones.append(marked)
        r, c = children(rows, cols, k)
        parent_max, parent_min = np.repeat(high[level][rows, cols], k * k), np.repeat(low[level][rows, cols], k * k)
        mx, mn = high[level + 1][r, c], low[level + 1][r, c]
        maxima.append(parent_max - mx)
        count += len(r)
        if level + 1 == len(fanouts):
            break
        mixed = mx != mn
        shape.append(mixed)
        base = {"parent": mn - parent_min, "own": mx - mn, "own_minus_one": mx - mn - 1}[min_base]
        minima.append(base[mixed])
        marked += int(mixed.sum())
        rows, cols = r[mixed], c[mixed]
    join = lambda parts, kind: np.concatenate(parts).astype(kind) if parts else np.zeros(0, kind)
    return {"vmin": vmin, "vmax": vmax, "shape": join(shape, np.uint8), "maxima": join(maxima, np.int64), "minima": join(minima, np.int64), "starts": starts, "ones": ones}


class ExtremaTree:
    """Queries on the encoded form. Coordinates are those of the block; bounds are inclusive."""

    def __init__(self, fanouts: tuple[int, ...], vmin: int, vmax: int, shape: bytes | None, maxima: bytes | None, minima: bytes | None, starts: list[int], ones: list[int], min_base: str = "parent"):
        self.fanouts, self.vmin, self.vmax, self.min_base = tuple(fanouts), vmin, vmax, min_base
        self.starts, self.ones = list(starts), list(ones)
        self.flat = vmin == vmax or not fanouts
        if not self.flat:
            self.shape, self.maxima, self.minima = RankedBits.from_bytes(shape), codes_of(maxima), codes_of(minima)
        self.side = int(np.prod(fanouts)) if fanouts else 1

    @classmethod
    def build(cls, matrix: np.ndarray, fanouts: tuple[int, ...], codec: Codec = Codec()) -> "ExtremaTree":
        s = sequences(matrix.astype(np.int64), tuple(fanouts), codec.min_base)
        shape, maxima, minima = encode(s, codec)
        return cls(fanouts, s["vmin"], s["vmax"], shape, maxima, minima, s["starts"], s["ones"], codec.min_base)

    # positions of the first child: by the rank of the parent among its level's mixed nodes
    def _first_child(self, z: np.ndarray, level: int) -> np.ndarray:
        k2 = self.fanouts[level] ** 2
        if level == 0:
            return np.zeros(len(z), np.int64)
        return self.starts[level] + (self.shape.rank1(z) - self.ones[level - 1] - 1) * k2

    def _step(self, level: int, z: np.ndarray, mx: np.ndarray, mn: np.ndarray | None) -> tuple:
        """maximum, minimum (if wanted) and whether it is mixed, of nodes at positions z of `level` (1 is below the root)."""
        mx = mx - self.maxima.get(z)
        if level == len(self.fanouts):
            return mx, mx, np.zeros(len(z), bool)
        mixed = self.shape[z] == 1
        if mn is None:
            return mx, None, mixed
        low = mx.copy()
        gap = self.minima.get(self.shape.rank1(z[mixed]) - 1)
        low[mixed] = mn[mixed] + gap if self.min_base == "parent" else mx[mixed] - gap - (self.min_base == "own_minus_one")
        return mx, low, mixed

    def cells(self, rows: np.ndarray, cols: np.ndarray, trace: bool = False):
        """Values of cells; with trace, also the levels that each walk went down."""
        rows, cols = np.asarray(rows, np.int64), np.asarray(cols, np.int64)
        out = np.full(len(rows), self.vmax, np.int64)
        depth = np.zeros(len(rows), np.int64)
        if not self.flat:
            lane, z, side = np.arange(len(rows)), np.full(len(rows), -1, np.int64), self.side
            for level, k in enumerate(self.fanouts):
                side //= k
                z = self._first_child(z, level) + rows[lane] // side % k * k + cols[lane] // side % k
                mx, _, mixed = self._step(level + 1, z, out[lane], None)
                out[lane] = mx
                depth[lane] = level + 1
                lane, z = lane[mixed], z[mixed]
                if not len(lane):
                    break
        return (out, depth) if trace else out

    def search(self, r1: int, r2: int, c1: int, c2: int, vb: int, ve: int, counters: dict | None = None) -> np.ndarray:
        """Rectangles (r1, r2, c1, c2) of the cells in the window with values in [vb, ve]; they don't overlap."""
        return self.search_many(np.array([[r1, r2, c1, c2]], np.int64), np.array([vb]), np.array([ve]), counters)[1]

    def search_many(self, boxes: np.ndarray, vb: np.ndarray, ve: np.ndarray, counters: dict | None = None, first: bool = False, kinds: list | None = None) -> tuple[np.ndarray, np.ndarray]:
        """search() for many windows in one walk: the window's index and the rectangle of each find.

        With `first`, a window's walk ends on the level of its first find. `kinds` takes (is uniform, greatest value)
        of the blocks found; `counters` the nodes visited, in all and as an array `by_window`.
        """
        r1, r2, c1, c2 = boxes.T
        asked = (r1 <= r2) & (c1 <= c2) & (vb <= ve) & (self.vmin <= ve) & (self.vmax >= vb)
        whole = asked & ((self.vmin >= vb) & (self.vmax <= ve) | self.flat)
        lanes, found = [np.flatnonzero(whole)], [boxes[whole]]
        if kinds is not None:
            kinds.append((np.full(len(lanes[0]), self.flat), np.full(len(lanes[0]), self.vmax)))
        if counters is not None:
            counters["by_window"] = np.zeros(len(boxes), np.int64)
        left = np.flatnonzero(asked & ~whole)
        # windows of so many cells at a time bound the front's memory
        area = np.cumsum((r2 - r1 + 1)[left] * (c2 - c1 + 1)[left])
        for part in np.split(left, np.flatnonzero(np.diff(area // FRONT_CELLS)) + 1):
            self._walk(part, boxes, vb, ve, counters, first, lanes, found, kinds)
        return np.concatenate(lanes), np.concatenate(found)

    def _walk(self, lane: np.ndarray, boxes: np.ndarray, vb: np.ndarray, ve: np.ndarray, counters: dict | None, first: bool, lanes: list, found: list, kinds: list | None = None) -> None:
        n = len(lane)
        z, rows, cols = np.full(n, -1, np.int64), np.zeros(n, np.int64), np.zeros(n, np.int64)
        mx, mn = np.full(n, self.vmax, np.int64), np.full(n, self.vmin, np.int64)
        side, over = self.side, np.zeros(len(boxes), bool)
        for level, k in enumerate(self.fanouts):
            if not len(z):
                return
            side //= k
            r, c = children(rows, cols, k)
            lane = np.repeat(lane, k * k)
            r1, r2, c1, c2 = boxes[lane].T
            meets = np.flatnonzero((r * side <= r2) & ((r + 1) * side > r1) & (c * side <= c2) & ((c + 1) * side > c1))
            parent, place = np.divmod(meets, k * k)
            z = self._first_child(z, level)[parent] + place
            r, c, lane = r[meets], c[meets], lane[meets]
            mx, mn, mixed = self._step(level + 1, z, mx[parent], mn[parent])
            if counters is not None:
                counters["visited"] = counters.get("visited", 0) + len(z)
                np.add.at(counters["by_window"], lane, 1)
            low, high = vb[lane], ve[lane]
            inside = (mn >= low) & (mx <= high)
            if inside.any():
                ri, ci, own = r[inside] * side, c[inside] * side, lane[inside]
                r1, r2, c1, c2 = boxes[own].T
                lanes.append(own)
                found.append(np.stack([np.maximum(ri, r1), np.minimum(ri + side - 1, r2), np.maximum(ci, c1), np.minimum(ci + side - 1, c2)], 1))
                over[own] = first
                if kinds is not None:
                    kinds.append((~mixed[inside], mx[inside]))
            open_ = mixed & ~inside & (mn <= high) & (mx >= low) & ~over[lane]
            z, mx, mn, rows, cols, lane = z[open_], mx[open_], mn[open_], r[open_], c[open_], lane[open_]

    def values_in(self, boxes: np.ndarray, vb: np.ndarray, ve: np.ndarray) -> tuple[np.ndarray, ...]:
        """(window's index, row, column, value) of the cells in the windows with values in [vb, ve].

        A uniform block found by the walk gives its value to all its cells; only cells of mixed blocks that lie
        wholly in the range are looked up.
        """
        kinds: list = []
        lane, found = self.search_many(boxes, vb, ve, kinds=kinds)
        uniform, top = (np.concatenate(x) for x in zip(*kinds))
        height, width = found[:, 1] - found[:, 0] + 1, found[:, 3] - found[:, 2] + 1
        area = height * width
        at = np.repeat(np.arange(len(found)), area)
        inner = np.arange(len(at)) - np.repeat(np.cumsum(area) - area, area)
        rows, cols = found[at, 0] + inner // width[at], found[at, 2] + inner % width[at]
        value, open_ = top[at], ~uniform[at]
        if open_.any():
            code = rows[open_] * self.side + cols[open_]
            if len(code) * 4 > self.side**2:  # so many repay reading the whole block
                value[open_] = self.decode().ravel()[code]
            else:
                once, back = np.unique(code, return_inverse=True)
                value[open_] = self.cells(once // self.side, once % self.side)[back]
        return lane[at], rows, cols, value

    def extrema(self, r1: int, r2: int, c1: int, c2: int) -> tuple[int, int] | None:
        """(min, max) of a window."""
        if r1 > r2 or c1 > c2:
            return None
        low, high = self.extrema_many(np.array([[r1, r2, c1, c2]], np.int64))
        return int(low[0]), int(high[0])

    def extrema_many(self, boxes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Least and greatest values of many windows (none empty) in one walk, down only into border blocks that could improve them."""
        n = len(boxes)
        low, high = np.full(n, np.iinfo(np.int64).max), np.full(n, np.iinfo(np.int64).min)
        if self.flat:
            return np.full(n, self.vmin), np.full(n, self.vmax)
        lane, z = np.arange(n), np.full(n, -1, np.int64)
        mx, mn = np.full(n, self.vmax, np.int64), np.full(n, self.vmin, np.int64)
        rows = cols = np.zeros(n, np.int64)
        side = self.side
        for level, k in enumerate(self.fanouts):
            if not len(z):
                break
            side //= k
            r, c = children(rows, cols, k)
            lane = np.repeat(lane, k * k)
            r1, r2, c1, c2 = boxes[lane].T
            meets = np.flatnonzero((r * side <= r2) & ((r + 1) * side > r1) & (c * side <= c2) & ((c + 1) * side > c1))
            parent, place = np.divmod(meets, k * k)
            z = self._first_child(z, level)[parent] + place
            r, c, lane, r1, r2, c1, c2 = (x[meets] for x in (r, c, lane, r1, r2, c1, c2))
            mx, mn, mixed = self._step(level + 1, z, mx[parent], mn[parent])
            whole = ~mixed | (r * side >= r1) & ((r + 1) * side - 1 <= r2) & (c * side >= c1) & ((c + 1) * side - 1 <= c2)
            np.minimum.at(low, lane[whole], mn[whole])
            np.maximum.at(high, lane[whole], mx[whole])
            open_ = ~whole & ((mn < low[lane]) | (mx > high[lane]))
            z, mx, mn, rows, cols, lane = z[open_], mx[open_], mn[open_], r[open_], c[open_], lane[open_]
        return low, high

    def exists(self, r1: int, r2: int, c1: int, c2: int, vb: int, ve: int) -> bool:
        """Whether the window has a value in [vb, ve]; ends on the level of the first proof."""
        return len(self.search_many(np.array([[r1, r2, c1, c2]], np.int64), np.array([vb]), np.array([ve]), first=True)[0]) > 0

    def decode(self) -> np.ndarray:
        """The whole block."""
        full = np.full((1, 1), self.vmax, np.int64)
        if self.flat:
            return np.full((self.side, self.side), self.vmax, np.int64)
        gaps, bits = self.maxima.decode(), self.shape[np.arange(self.shape.n)] == 1
        rows = cols = np.zeros(1, np.int64)
        for level, k in enumerate(self.fanouts):
            r, c = children(rows, cols, k)
            at = self.starts[level]
            full = np.repeat(np.repeat(full, k, 0), k, 1)
            full[r, c] -= gaps[at : at + len(r)]
            if level + 1 < len(self.fanouts):
                mixed = bits[at : at + len(r)]
                rows, cols = r[mixed], c[mixed]
        return full

    def size_bits(self) -> dict[str, int]:
        """Bits of each component; offsets and headers are what reading takes beside the sequences."""
        offsets = 64 * (len(self.starts) + len(self.ones))
        if self.flat:
            return {"shape": 0, "directory": 0, "maxima": 0, "minima": 0, "root": 128, "offsets": offsets, "headers": 0}
        parts = {"shape": self.shape.n, "directory": self.shape.extra_bits(), "maxima": self.maxima.bits(), "minima": self.minima.bits()}
        blobs = 8 * (self.shape.byte_length() + self.maxima.byte_length() + self.minima.byte_length())
        return parts | {"root": 128, "offsets": offsets, "headers": blobs - sum(parts.values())}


def encode(s: dict, codec: Codec) -> tuple[bytes | None, bytes | None, bytes | None]:
    """The three components of sequences() as blobs; none for a uniform block."""
    if s["vmin"] == s["vmax"]:
        return None, None, None
    levels = 1 if codec.packed else codec.max_levels

    def coded(values: np.ndarray, starts: list[int], widths: tuple[int, ...] | None) -> bytes:
        one = lambda part: SplitCodes(part, levels, list(widths) if widths else None, codec.directory)
        return (one(values) if codec.code_scope == "component" else LevelCodes([one(part) for part in np.split(values, starts[1:])])).to_bytes()

    return RankedBits(s["shape"], codec.directory).to_bytes(), coded(s["maxima"], s["starts"], codec.max_widths), coded(s["minima"], s["ones"], codec.min_widths)
