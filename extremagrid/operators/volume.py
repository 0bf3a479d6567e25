"""Rasters over time: the extrema tree with a third axis, whose blocks have k^3 children.

The sequences, their codes and the walk from extremes to extremes are those of the tree of two axes; only blocks
have three places. A volume is stored as cubes, as a raster is as tiles.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.schedule import Fanouts, _div
from ..shared import written
from .query import HIGHEST, LOWEST, PACK
from .tree import Codec, ExtremaTree, encode

AXES = ("t", "row", "col")
KEYS = tuple(f"cube_{a}" for a in AXES)
CUBE = ", ".join(f"{k} long" for k in KEYS) + ", vmin long, vmax long, vmin_real long, vmax_real long, shape binary, maxgap binary, mingap binary, starts array<long>, ones array<long>"


def steps(k: int) -> np.ndarray:
    return np.stack(np.meshgrid(*[np.arange(k)] * 3, indexing="ij"), -1).reshape(-1, 3)


def volume_sequences(cube: np.ndarray, fanouts: tuple[int, ...], min_base: str = "parent") -> dict:
    """sequences() of a cube: children in order of t, row, col."""
    high, low = [cube], [cube]
    for k in reversed(fanouts):
        n = high[0].shape[0] // k
        high.insert(0, high[0].reshape(n, k, n, k, n, k).max((1, 3, 5)))
        low.insert(0, low[0].reshape(n, k, n, k, n, k).min((1, 3, 5)))
    vmax, vmin = int(high[0].ravel()[0]), int(low[0].ravel()[0])
    shape, maxima, minima, starts, ones = [np.zeros(0, bool)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [], []
    nodes = np.zeros((int(vmax != vmin), 3), np.int64)
    count = marked = 0
    for level, k in enumerate(fanouts):
        starts.append(count)
        ones.append(marked)
        made = (nodes[:, None, :] * k + steps(k)[None]).reshape(-1, 3)
        of_parent = [np.repeat(x[level][tuple(nodes.T)], k**3) for x in (high, low)]
        mx, mn = (x[level + 1][tuple(made.T)] for x in (high, low))
        maxima.append(of_parent[0] - mx)
        count += len(made)
        if level + 1 == len(fanouts):
            break
        mixed = mx != mn
        shape.append(mixed)
        minima.append({"parent": mn - of_parent[1], "own": mx - mn, "own_minus_one": mx - mn - 1}[min_base][mixed])
        marked += int(mixed.sum())
        nodes = made[mixed]
    return {"vmin": vmin, "vmax": vmax, "shape": np.concatenate(shape).astype(np.uint8), "maxima": np.concatenate(maxima), "minima": np.concatenate(minima), "starts": starts, "ones": ones}


class ExtremaVolume(ExtremaTree):
    """Queries on an encoded cube. A box is (low t, row, col) and (high t, row, col), inclusive."""

    @classmethod
    def build(cls, cube: np.ndarray, fanouts: tuple[int, ...], codec: Codec = Codec()) -> "ExtremaVolume":
        s = volume_sequences(cube.astype(np.int64), tuple(fanouts), codec.min_base)
        return cls(fanouts, s["vmin"], s["vmax"], *encode(s, codec), s["starts"], s["ones"], codec.min_base)

    def _child(self, z: np.ndarray, level: int) -> np.ndarray:
        if level == 0:
            return np.zeros(len(z), np.int64)
        return self.starts[level] + (self.shape.rank1(z) - self.ones[level - 1] - 1) * self.fanouts[level] ** 3

    def at(self, places: np.ndarray) -> np.ndarray:
        """Values of cells at (t, row, col)."""
        out = np.full(len(places), self.vmax, np.int64)
        if self.flat:
            return out
        lane, z, side = np.arange(len(places)), np.full(len(places), -1, np.int64), self.side
        for level, k in enumerate(self.fanouts):
            side //= k
            digit = places[lane] // side % k
            z = self._child(z, level) + (digit[:, 0] * k + digit[:, 1]) * k + digit[:, 2]
            out[lane], _, mixed = self._step(level + 1, z, out[lane], None)
            lane, z = lane[mixed], z[mixed]
            if not len(lane):
                break
        return out

    def boxes(self, low: np.ndarray, high: np.ndarray, vb: np.ndarray, ve: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(box's index, lowest, highest place) of blocks, cut to the boxes, whose values all lie in [vb, ve]."""
        asked = (low <= high).all(1) & (vb <= ve) & (self.vmin <= ve) & (self.vmax >= vb)
        whole = asked & ((self.vmin >= vb) & (self.vmax <= ve) | self.flat)
        lanes, lows, highs = [np.flatnonzero(whole)], [low[whole]], [high[whole]]
        lane = np.flatnonzero(asked & ~whole)
        z, nodes, side = np.full(len(lane), -1, np.int64), np.zeros((len(lane), 3), np.int64), self.side
        mx, mn = np.full(len(lane), self.vmax, np.int64), np.full(len(lane), self.vmin, np.int64)
        for level, k in enumerate(self.fanouts):
            if not len(z):
                break
            side //= k
            made, each = (nodes[:, None, :] * k + steps(k)[None]).reshape(-1, 3), np.repeat(lane, k**3)
            meets = np.flatnonzero(((made * side <= high[each]) & ((made + 1) * side > low[each])).all(1))
            parent, place = np.divmod(meets, k**3)
            z, lane, nodes = self._child(z, level)[parent] + place, each[meets], made[meets]
            mx, mn, mixed = self._step(level + 1, z, mx[parent], mn[parent])
            inside = (mn >= vb[lane]) & (mx <= ve[lane])
            own, first = lane[inside], nodes[inside] * side
            lanes.append(own)
            lows.append(np.maximum(first, low[own]))
            highs.append(np.minimum(first + side - 1, high[own]))
            open_ = mixed & ~inside & (mn <= ve[lane]) & (mx >= vb[lane])
            z, mx, mn, nodes, lane = z[open_], mx[open_], mn[open_], nodes[open_], lane[open_]
        return np.concatenate(lanes), np.concatenate(lows), np.concatenate(highs)


@dataclass(frozen=True)
class VolumeStore:
    """Cubes of a volume with the given extents (t, row, col)."""

    extents: tuple[int, int, int]
    cube: Fanouts
    cubes: DataFrame
    codec: Codec = field(default_factory=Codec)


def volume_of(row: dict, store_levels: tuple[int, ...], min_base: str) -> ExtremaVolume:
    return ExtremaVolume(store_levels, row["vmin"], row["vmax"], row["shape"], row["maxgap"], row["mingap"], row["starts"] or [], row["ones"] or [], min_base)


def encode_volume(cells: DataFrame, extents: tuple[int, int, int], k: int = 2, side: int = 32, codec: Codec | None = None) -> VolumeStore:
    """Encode cells (t, row, col, value; absent or null: 0) as cubes of k^n >= `side` cells a side, written to the shared folder.

    Cells move as rows, with one exchange by cube. Of cells at one place, the greatest value counts.
    """
    codec, levels = codec or Codec(), Fanouts.single(k, side, side)
    s, counts = levels.side, [-(-n // levels.side) for n in extents]

    def run(table: pa.Table) -> pa.Table:
        keys = [table.column(x)[0].as_py() for x in KEYS]
        full = np.zeros((s, s, s), np.int64)
        t, r, c, value = (table.column(x).to_numpy() for x in (*AXES, "value"))
        order = np.argsort(value, kind="stable")
        order = order[t[order] >= 0]
        full[t[order] % s, r[order] % s, c[order] % s] = value[order]
        real = full[tuple(slice(0, n - x * s) for n, x in zip(extents, keys))]
        q = volume_sequences(full, levels.levels, codec.min_base)
        row = dict(zip(KEYS, keys)) | {"vmin": q["vmin"], "vmax": q["vmax"], "vmin_real": int(real.min()), "vmax_real": int(real.max())} | dict(zip(("shape", "maxgap", "mingap"), encode(q, codec))) | {"starts": q["starts"], "ones": q["ones"]}
        kinds = [(x, pa.int64()) for x in (*KEYS, "vmin", "vmax", "vmin_real", "vmax_real")] + [(x, pa.binary()) for x in ("shape", "maxgap", "mingap")] + [(x, pa.list_(pa.int64())) for x in ("starts", "ones")]
        return pa.Table.from_pylist([row], schema=pa.schema(kinds))

    longs = [F.col(a).cast("long").alias(a) for a in AXES]
    inside = cells.select(*longs, F.coalesce(F.col("value").cast("long"), F.lit(0)).alias("value")).where(" and ".join(f"{a} >= 0 and {a} < {n}" for a, n in zip(AXES, extents)))
    keyed = inside.select(*(_div(F.col(a), s).alias(k_) for a, k_ in zip(AXES, KEYS)), *AXES, "value")
    marks = cells.sparkSession.range(counts[0] * counts[1] * counts[2]).select(_div(F.col("id"), counts[1] * counts[2]).alias(KEYS[0]), F.pmod(_div(F.col("id"), counts[2]), F.lit(counts[1])).alias(KEYS[1]), F.pmod("id", F.lit(counts[2])).alias(KEYS[2]), *(F.lit(-1).cast("long").alias(a) for a in AXES), F.lit(0).cast("long").alias("value"))
    cubes = keyed.unionByName(marks).groupBy(*KEYS).applyInArrow(run, CUBE)
    return VolumeStore(extents, levels, written(cubes, "cubes"), codec)


def _packed(store: VolumeStore, queries: DataFrame, fields: list[str]) -> DataFrame:
    """Cubes with their queries, up to PACK of them a row."""
    counts = queries.groupBy(*KEYS).agg(F.ceil(F.count(F.lit(1)) / PACK).alias("parts"))  # counted before they move
    salt = F.pmod(F.xxhash64(*fields), F.col("parts"))
    batched = queries.join(counts, list(KEYS)).withColumn("salt", salt).groupBy(*KEYS, "salt").agg(F.collect_list(F.struct(*fields)).alias("qs")).drop("salt")
    return store.cubes.join(batched, list(KEYS))


def volume_cells(store: VolumeStore, points: DataFrame) -> DataFrame:
    """qid, t, row, col, value of points (qid, t, row, col) inside the extents."""
    s, levels, base = store.cube.side, store.cube.levels, store.codec.min_base
    keyed = points.where(" and ".join(f"{a} >= 0 and {a} < {n}" for a, n in zip(AXES, store.extents))).select(*(_div(F.col(a).cast("long"), s).alias(k) for a, k in zip(AXES, KEYS)), "qid", *(F.col(a).cast("long").alias(a) for a in AXES))

    def run(batches):
        for batch in batches:
            for cube in batch.to_pylist():
                places = np.array([[q[a] for a in AXES] for q in cube["qs"]], np.int64)
                value = volume_of(cube, levels, base).at(places % s)
                yield pa.RecordBatch.from_arrays([pa.array([q["qid"] for q in cube["qs"]], pa.int64()), *(pa.array(places[:, k]) for k in range(3)), pa.array(value)], ["qid", *AXES, "value"])

    return _packed(store, keyed, ["qid", *AXES]).mapInArrow(run, "qid long, t long, row long, col long, value long")


def search_volume(store: VolumeStore, windows: DataFrame) -> DataFrame:
    """qid, t1, t2, r1, r2, c1, c2: blocks of cells with values in [vb, ve] inside windows of the same columns; they don't overlap.

    Cubes whose extremes miss the range are dropped before any blob is read; bounds of values that are null are open.
    """
    s, levels, base, extents = store.cube.side, store.cube.levels, store.codec.min_base, store.extents
    names = (("t1", "t2"), ("r1", "r2"), ("c1", "c2"))
    w = windows.select("qid", *(x for (a, b), n in zip(names, extents) for x in (F.greatest(F.col(a), F.lit(0)).cast("long").alias(a), F.least(F.col(b), F.lit(n - 1)).cast("long").alias(b))), F.coalesce("vb", F.lit(LOWEST)).alias("vb"), F.coalesce("ve", F.lit(HIGHEST)).alias("ve")).where("t1 <= t2 and r1 <= r2 and c1 <= c2 and vb <= ve")
    for (a, b), key in zip(names, KEYS):
        w = w.withColumn(key, F.explode(F.sequence(_div(F.col(a), s), _div(F.col(b), s))))
    fields = ["qid", "t1", "t2", "r1", "r2", "c1", "c2", "vb", "ve"]
    index = store.cubes.select(*KEYS, "vmin_real", "vmax_real")
    met = w.join(index, list(KEYS)).where("vmin_real <= ve and vmax_real >= vb").select(*KEYS, *fields)

    def run(batches):
        for batch in batches:
            for cube in batch.to_pylist():
                origin = np.array([cube[k] * s for k in KEYS])
                q = {f: np.array([x[f] for x in cube["qs"]], np.int64) for f in fields}
                low = np.maximum(np.stack([q["t1"], q["r1"], q["c1"]], 1) - origin, 0)
                high = np.minimum(np.stack([q["t2"], q["r2"], q["c2"]], 1) - origin, s - 1)
                lane, a, b = volume_of(cube, levels, base).boxes(low, high, q["vb"], q["ve"])
                a, b = a + origin, b + origin
                yield pa.RecordBatch.from_arrays([pa.array(q["qid"][lane]), *(pa.array(x[:, k]) for k in range(3) for x in (a, b))], ["qid", "t1", "t2", "r1", "r2", "c1", "c2"])

    return _packed(store, met, fields).mapInArrow(run, "qid long, t1 long, t2 long, r1 long, r2 long, c1 long, c2 long")
