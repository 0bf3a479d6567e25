"""Earlier and plain structures for one block: each has cells(), search_many(), size_bits(), and a form in bytes.

search_many() takes windows as rows (r1, r2, c1, c2) and ranges of values, and gives the window's index and the
rectangle of each find; all walks take many queries at once, level by level, as the extrema tree's do.
"""

from __future__ import annotations

import io
import zlib

import numpy as np

from ..functions.bits import RankedBits
from ..operators.tree import children, sequences

NOTHING = np.zeros(0, np.int64), np.zeros((0, 4), np.int64)


def to_bytes(arrays: dict[str, np.ndarray]) -> bytes:
    held = io.BytesIO()
    np.savez(held, **arrays)
    return held.getvalue()


def from_bytes(data: bytes) -> dict[str, np.ndarray]:
    with np.load(io.BytesIO(data), allow_pickle=False) as arrays:
        return dict(arrays)


def _blob(bits: RankedBits) -> np.ndarray:
    return np.frombuffer(bits.to_bytes(), np.uint8)


class BlockTree:
    """Tree of a set of points in 2 or 3 dimensions: a bit for each child of a non-empty block, empty blocks cut off.

    The bits of the upper levels have a rank directory; the last level's need none.
    """

    def __init__(self, points: np.ndarray, levels: tuple[int, ...], directory: str = "sparse"):
        self.levels, self.d = tuple(levels), points.shape[1]
        self.side, self.empty = int(np.prod(self.levels)) if levels else 1, not len(points)
        nodes, side = np.zeros((0 if self.empty else 1, self.d), np.int64), self.side
        bits, self.starts, self.ones, count, marked = [np.zeros(0, np.uint8)], [], [], 0, 0
        base = (self.side + 1) ** np.arange(self.d)[::-1]
        for k in self.levels:
            side //= k
            made = (nodes[:, None, :] * k + self._steps(k)[None]).reshape(-1, self.d)
            present = np.isin((made * base).sum(1), np.unique((points // side * base).sum(1)))
            self.starts.append(count)
            self.ones.append(marked)
            bits.append(present.astype(np.uint8))
            count, marked, nodes = count + len(made), marked + int(present.sum()), made[present]
        self.count = count
        self.upper, self.last = RankedBits(np.concatenate(bits[:-1]), directory), RankedBits(bits[-1], "none")

    def _steps(self, k: int) -> np.ndarray:
        return np.stack(np.meshgrid(*[np.arange(k)] * self.d, indexing="ij"), -1).reshape(-1, self.d)

    def arrays(self) -> dict[str, np.ndarray]:
        return {"levels": np.array(self.levels, np.int64), "d": np.array(self.d), "empty": np.array(self.empty), "starts": np.array(self.starts), "ones": np.array(self.ones), "upper": _blob(self.upper), "last": _blob(self.last), "count": np.array(self.count)}

    @classmethod
    def of(cls, a: dict[str, np.ndarray]) -> "BlockTree":
        self = cls.__new__(cls)
        self.levels, self.d, self.empty, self.count = tuple(a["levels"].tolist()), int(a["d"]), bool(a["empty"]), int(a["count"])
        self.side = int(np.prod(self.levels)) if self.levels else 1
        self.starts, self.ones = a["starts"].tolist(), a["ones"].tolist()
        self.upper, self.last = RankedBits.from_bytes(a["upper"].tobytes()), RankedBits.from_bytes(a["last"].tobytes())
        return self

    def boxes(self, low: np.ndarray, high: np.ndarray, counters: dict | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(box's index, point) for all points with low <= point <= high of many boxes."""
        n = 0 if self.empty else len(low)
        lane, nodes, z, side = np.arange(n), np.zeros((n, self.d), np.int64), np.zeros(n, np.int64), self.side
        for level, k in enumerate(self.levels):
            side //= k
            each = k**self.d
            first = np.zeros(len(z), np.int64) if level == 0 else self.starts[level] + (self.upper.rank1(z) - self.ones[level - 1] - 1) * each
            made = (nodes[:, None, :] * k + self._steps(k)[None]).reshape(-1, self.d)
            lane = np.repeat(lane, each)
            meets = np.flatnonzero(((made * side <= high[lane]) & ((made + 1) * side > low[lane])).all(1))
            z = (first[:, None] + np.arange(each)).ravel()[meets]
            if counters is not None:
                counters["visited"] = counters.get("visited", 0) + len(z)
            on = (self.last[z - self.starts[-1]] if level + 1 == len(self.levels) else self.upper[z]) == 1
            lane, nodes, z = lane[meets][on], made[meets][on], z[on]
        return lane, nodes


def _cells_as_boxes(at: np.ndarray) -> np.ndarray:
    return np.stack([at[:, 0], at[:, 0], at[:, 1], at[:, 1]], 1)


class BinaryTree:
    """0/1 block: the tree of its ones. Zeros can't be searched for."""

    def __init__(self, matrix: np.ndarray, levels: tuple[int, ...]):
        self.tree = BlockTree(np.argwhere(matrix > 0), levels)

    def arrays(self):
        return self.tree.arrays()

    @classmethod
    def of(cls, a):
        self = cls.__new__(cls)
        self.tree = BlockTree.of(a)
        return self

    def cells(self, rows, cols, counters=None):
        at = np.stack([rows, cols], 1)
        out = np.zeros(len(at), np.int64)
        out[self.tree.boxes(at, at, counters)[0]] = 1
        return out

    def search_many(self, boxes, vb, ve, counters=None):
        asked = np.flatnonzero((vb <= 1) & (ve >= 1))
        lane, at = self.tree.boxes(boxes[asked][:, [0, 2]], boxes[asked][:, [1, 3]], counters)
        return asked[lane], _cells_as_boxes(at)

    def size_bits(self) -> int:
        return self.tree.count


#: States of a block in a tree of a forest that has no node of its own there.
BLACK, WHITE = -2, -3


class Forest:
    """Two-colour trees of 0/1 blocks: uniform blocks of either colour are cut off; a colour bit for each uniform inner block.

    The trees' sequences stand one after the other, so that walks in different trees go on together.
    """

    def __init__(self, masks: list[np.ndarray], levels: tuple[int, ...]):
        self.levels, self.side = tuple(levels), int(np.prod(levels)) if levels else 1
        shapes, colours, cells, rows = [np.zeros(0, np.uint8)], [np.zeros(0, np.uint8)], [np.zeros(0, np.uint8)], []
        deep = len(self.levels)
        for mask in masks:
            s = sequences(mask.astype(np.int64), self.levels)
            flat = s["vmin"] == s["vmax"]
            last = s["starts"][-1] if deep and not flat else 0
            value = (1 - s["maxima"]).astype(np.uint8)  # a block's greatest value is 1 wherever its parent is mixed
            rows.append([BLACK if flat and s["vmax"] else WHITE if flat else -1, sum(map(len, shapes)), int(sum(x.sum() for x in shapes)), sum(map(len, colours)), sum(map(len, cells)), *s["starts"], *s["ones"]])
            shapes.append(s["shape"])
            colours.append(value[:last][s["shape"] == 0])
            cells.append(value[last:])
        table = np.array(rows, np.int64).reshape(len(masks), 5 + 2 * deep)
        self._set(table, RankedBits(np.concatenate(shapes)), RankedBits(np.concatenate(colours), "none"), RankedBits(np.concatenate(cells), "none"))

    def _set(self, table, shape, colours, cell_bits):
        deep = len(self.levels)
        self.table, self.shape, self.colours, self.cell_bits = table, shape, colours, cell_bits
        self.root, self.base, self.rank_base, self.colour_base, self.cell_base = table[:, :5].T
        self.starts, self.ones = table[:, 5 : 5 + deep], table[:, 5 + deep :]

    def arrays(self) -> dict[str, np.ndarray]:
        return {"levels": np.array(self.levels, np.int64), "table": self.table, "shape": _blob(self.shape), "colours": _blob(self.colours), "cells": _blob(self.cell_bits)}

    @classmethod
    def of(cls, a: dict[str, np.ndarray]) -> "Forest":
        self = cls.__new__(cls)
        self.levels = tuple(a["levels"].tolist())
        self.side = int(np.prod(self.levels)) if self.levels else 1
        self._set(a["table"], *(RankedBits.from_bytes(a[k].tobytes()) for k in ("shape", "colours", "cells")))
        return self

    def step(self, tree: np.ndarray, z: np.ndarray, place: np.ndarray, level: int) -> np.ndarray:
        """State of the `place`-th child of blocks with state z on `level`: a position in the tree, BLACK or WHITE."""
        out, inner = z.copy(), np.flatnonzero(z >= -1)
        t, at, k2 = tree[inner], z[inner], self.levels[level] ** 2
        if level == 0:
            child = place[inner]
        else:
            rank = self.shape.rank1(self.base[t] + at) - self.rank_base[t]
            child = self.starts[t, level] + (rank - self.ones[t, level - 1] - 1) * k2 + place[inner]
        if level + 1 == len(self.levels):
            bit = self.cell_bits[self.cell_base[t] + child - self.starts[t, level]]
            out[inner] = np.where(bit == 1, BLACK, WHITE)
        else:
            mixed = self.shape[self.base[t] + child] == 1
            zeros = child - (self.shape.rank1(self.base[t] + child) - self.rank_base[t])
            colour = self.colours[np.where(mixed, 0, self.colour_base[t] + zeros)]
            out[inner] = np.where(mixed, child, np.where(colour == 1, BLACK, WHITE))
        return out

    def has(self, tree: np.ndarray, rows: np.ndarray, cols: np.ndarray, counters: dict | None = None) -> np.ndarray:
        """Whether each tree has its cell."""
        z, side = self.root[tree], self.side
        for level, k in enumerate(self.levels):
            side //= k
            if counters is not None:
                counters["visited"] = counters.get("visited", 0) + int((z >= -1).sum())
            z = self.step(tree, z, rows // side % k * k + cols // side % k, level)
        return z == BLACK

    def between(self, boxes: np.ndarray, high: np.ndarray, low: np.ndarray, counters: dict | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Index and rectangle of what is black in tree `high` and white in tree `low`, both trees walked together.

        A `high` beyond the trees is black all over, a `low` below them white.
        """
        count = len(self.root)
        state = lambda tree, past, none: np.where(tree >= count, past, np.where(tree < 0, none, self.root[np.clip(tree, 0, max(0, count - 1))] if count else past))
        a, b = state(high, BLACK, WHITE), state(low, BLACK, WHITE)
        high, low = (np.clip(t, 0, max(0, count - 1)) for t in (high, low))
        lane, rows, cols, side = np.arange(len(boxes)), np.zeros(len(boxes), np.int64), np.zeros(len(boxes), np.int64), self.side
        lanes, found = [np.zeros(0, np.int64)], [np.zeros((0, 4), np.int64)]

        def settle():
            whole = (a == BLACK) & (b == WHITE)
            r1, r2, c1, c2 = boxes[lane[whole]].T
            top, left = rows[whole] * side, cols[whole] * side
            lanes.append(lane[whole])
            found.append(np.stack([np.maximum(top, r1), np.minimum(top + side - 1, r2), np.maximum(left, c1), np.minimum(left + side - 1, c2)], 1))
            return ~whole & (a != WHITE) & (b != BLACK)

        go = settle()
        for level, k in enumerate(self.levels):
            a, b, lane, rows, cols = a[go], b[go], lane[go], rows[go], cols[go]
            side //= k
            r, c = children(rows, cols, k)
            each = np.repeat(lane, k * k)
            r1, r2, c1, c2 = boxes[each].T
            meets = np.flatnonzero((r * side <= r2) & ((r + 1) * side > r1) & (c * side <= c2) & ((c + 1) * side > c1))
            parent, place = np.divmod(meets, k * k)
            lane, rows, cols = each[meets], r[meets], c[meets]
            if counters is not None:
                counters["visited"] = counters.get("visited", 0) + int((a[parent] >= -1).sum() + (b[parent] >= -1).sum())
            a, b = (self.step(t[lane], s[parent], place, level) for t, s in ((high, a), (low, b)))
            go = settle()
        return np.concatenate(lanes), np.concatenate(found)

    def size_bits(self) -> int:
        return self.shape.n + self.colours.n + self.cell_bits.n


class TwoColourTree:
    """0/1 block as a forest of one tree."""

    def __init__(self, matrix: np.ndarray, levels: tuple[int, ...]):
        self.forest = Forest([matrix > 0], levels)

    def arrays(self):
        return self.forest.arrays()

    @classmethod
    def of(cls, a):
        self = cls.__new__(cls)
        self.forest = Forest.of(a)
        return self

    def cells(self, rows, cols, counters=None):
        return self.forest.has(np.zeros(len(rows), np.int64), np.asarray(rows), np.asarray(cols), counters).astype(np.int64)

    def search_many(self, boxes, vb, ve, counters=None):
        parts = []
        for value, high, low in ((1, 0, -1), (0, 1, 0)):  # zeros are what a black square has and the tree has not
            asked = np.flatnonzero((vb <= value) & (ve >= value))
            lane, found = self.forest.between(boxes[asked], np.full(len(asked), high), np.full(len(asked), low), counters)
            parts.append((asked[lane], found))
        return np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])

    def size_bits(self) -> int:
        return self.forest.size_bits()


class ThresholdForest:
    """A two-colour tree of the cells <= v for every distinct value v but the last. Refused beyond `most` trees x cells."""

    def __init__(self, matrix: np.ndarray, levels: tuple[int, ...], most: int = 1 << 28):
        self.values = np.unique(matrix)
        if len(self.values) * matrix.size > most:
            raise ValueError("too many values for a tree each")
        self.forest = Forest([matrix <= v for v in self.values[:-1]], levels)

    def arrays(self):
        return self.forest.arrays() | {"values": self.values}

    @classmethod
    def of(cls, a):
        self = cls.__new__(cls)
        self.values, self.forest = a["values"], Forest.of(a)
        return self

    def cells(self, rows, cols, counters=None):
        """A binary search over the thresholds for each cell."""
        rows, cols = np.asarray(rows), np.asarray(cols)
        low, high = np.zeros(len(rows), np.int64), np.full(len(rows), len(self.values) - 1)
        while (open_ := np.flatnonzero(low < high)).size:
            middle = (low[open_] + high[open_]) // 2
            has = self.forest.has(middle, rows[open_], cols[open_], counters)
            high[open_[has]], low[open_[~has]] = middle[has], middle[~has] + 1
        return self.values[low]

    def search_many(self, boxes, vb, ve, counters=None):
        high, low = np.searchsorted(self.values, ve, "right") - 1, np.searchsorted(self.values, vb, "left") - 1
        asked = np.flatnonzero(high > low)
        lane, found = self.forest.between(boxes[asked], high[asked], low[asked], counters)
        return asked[lane], found

    def size_bits(self) -> int:
        return self.forest.size_bits()


class ValueCube:
    """The tree of the points (row, col, rank of the value) in three dimensions."""

    def __init__(self, matrix: np.ndarray, k: int = 2, extent: tuple[int, int] | None = None):
        height, width = extent or matrix.shape
        self.values, rank = np.unique(matrix[:height, :width], return_inverse=True)
        r, c = np.indices((height, width))
        most, levels = max(height, width, len(self.values)), []
        while int(np.prod(levels)) < most:
            levels.append(k)
        self.tree = BlockTree(np.stack([r.ravel(), c.ravel(), rank.ravel()], 1), tuple(levels))

    def arrays(self):
        return self.tree.arrays() | {"values": self.values}

    @classmethod
    def of(cls, a):
        self = cls.__new__(cls)
        self.values, self.tree = a["values"], BlockTree.of(a)
        return self

    def cells(self, rows, cols, counters=None):
        """A walk along the value axis at each cell."""
        n = len(rows)
        low, high = (np.stack([rows, cols, np.full(n, z)], 1) for z in (0, len(self.values) - 1))
        lane, points = self.tree.boxes(low, high, counters)
        out = np.zeros(n, np.int64)
        out[lane] = self.values[points[:, 2]]
        return out

    def search_many(self, boxes, vb, ve, counters=None):
        low, high = np.searchsorted(self.values, vb, "left"), np.searchsorted(self.values, ve, "right") - 1
        asked = np.flatnonzero(low <= high)
        b = boxes[asked]
        lane, points = self.tree.boxes(np.stack([b[:, 0], b[:, 2], low[asked]], 1), np.stack([b[:, 1], b[:, 3], high[asked]], 1), counters)
        return asked[lane], _cells_as_boxes(points[:, :2])

    def size_bits(self) -> int:
        return self.tree.count


class PlainTile:
    """The values themselves, in 32 or 64 bits."""

    def __init__(self, matrix: np.ndarray):
        self.data = matrix.astype(np.int32 if abs(matrix).max(initial=0) < 1 << 31 else np.int64)

    def arrays(self):
        return {"data": self.data}

    @classmethod
    def of(cls, a):
        self = cls.__new__(cls)
        self.data = a["data"]
        return self

    def matrix(self) -> np.ndarray:
        return self.data

    def cells(self, rows, cols, counters=None):
        return self.matrix()[rows, cols].astype(np.int64)

    def search_many(self, boxes, vb, ve, counters=None):
        """Each window is scanned."""
        lanes, found = [NOTHING[0]], [NOTHING[1]]
        for k, (r1, r2, c1, c2) in enumerate(boxes.tolist()):
            part = self.matrix()[r1 : r2 + 1, c1 : c2 + 1]
            at = np.argwhere((part >= vb[k]) & (part <= ve[k])) + np.array([r1, c1])
            lanes.append(np.full(len(at), k))
            found.append(_cells_as_boxes(at))
        return np.concatenate(lanes), np.concatenate(found)

    def size_bits(self) -> int:
        return self.data.size * self.data.itemsize * 8


class DeflateTile(PlainTile):
    """Deflated values, inflated before any answer."""

    def __init__(self, matrix: np.ndarray):
        super().__init__(matrix)
        self.shape, self.kind, self.packed = self.data.shape, self.data.dtype, zlib.compress(self.data.tobytes())
        del self.data

    def arrays(self):
        return {"shape": np.array(self.shape), "wide": np.array(self.kind == np.int64), "packed": np.frombuffer(self.packed, np.uint8)}

    @classmethod
    def of(cls, a):
        self = cls.__new__(cls)
        self.shape, self.kind, self.packed = tuple(a["shape"].tolist()), np.dtype(np.int64 if a["wide"] else np.int32), a["packed"].tobytes()
        return self

    def matrix(self) -> np.ndarray:
        return np.frombuffer(zlib.decompress(self.packed), self.kind).reshape(self.shape)

    def size_bits(self) -> int:
        return 8 * len(self.packed)


class ZoneTile(PlainTile):
    """Plain values with their extremes, which answer for the whole tile where they can."""

    def __init__(self, matrix: np.ndarray):
        super().__init__(matrix)
        self.low, self.high = int(matrix.min()), int(matrix.max())

    @classmethod
    def of(cls, a):
        return cls(a["data"])

    def search_many(self, boxes, vb, ve, counters=None):
        whole = np.flatnonzero((vb <= self.low) & (ve >= self.high))
        open_ = np.flatnonzero(((vb > self.low) | (ve < self.high)) & (vb <= self.high) & (ve >= self.low))
        lane, found = super().search_many(boxes[open_], vb[open_], ve[open_])
        return np.concatenate([whole, open_[lane]]), np.concatenate([boxes[whole], found])

    def size_bits(self) -> int:
        return super().size_bits() + 128
