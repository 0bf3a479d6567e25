"""Baselines as tables of tiles, size formulas without building, and brute force."""

from __future__ import annotations

import time
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.query import BOUNDS, _blocks, _boxes, _clipped_windows, _met, _spread, _walks
from ..operators.store import TILES_PER_FILE, Spec, Store, in_tiles, matrix_of, tree_of
from ..plans.relational import ranked
from ..plans.schedule import _div
from ..shared import written
from .structures import BinaryTree, DeflateTile, PlainTile, ThresholdForest, TwoColourTree, ValueCube, ZoneTile, from_bytes, to_bytes

CLASSES = {"binary": BinaryTree, "two_colour": TwoColourTree, "forest": ThresholdForest, "cube": ValueCube, "plain": PlainTile, "deflate": DeflateTile, "zone": ZoneTile}
KINDS = tuple(CLASSES)


def make(kind: str, matrix: np.ndarray, spec: Spec, height: int, width: int):
    if kind in ("binary", "two_colour", "forest"):
        return CLASSES[kind](matrix, spec.tile.levels)
    if kind == "cube":
        return ValueCube(matrix, 2, (height, width))
    return CLASSES[kind](matrix[:height, :width])


@dataclass(frozen=True)
class Built:
    """A baseline's tiles: tile_row, tile_col, bits, blob; blob and bits are null where the structure was refused."""

    spec: Spec
    kind: str
    tiles: DataFrame


def build(cells: DataFrame, spec: Spec, kind: str) -> Built:
    """Encode cells in the structure `kind`, with one exchange by tile, as the store does."""
    def run(table: pa.Table) -> pa.Table:
        matrix, tr, tc, height, width = matrix_of(table, spec)
        try:
            made = make(kind, matrix, spec, height, width)
            bits, blob = int(made.size_bits()), to_bytes(made.arrays())
        except ValueError:
            bits = blob = None
        return pa.table({"tile_row": pa.array([tr], pa.int64()), "tile_col": pa.array([tc], pa.int64()), "bits": pa.array([bits], pa.int64()), "blob": pa.array([blob], pa.binary())})

    return Built(spec, kind, in_tiles(cells, spec).groupBy("tile_row", "tile_col").applyInArrow(run, "tile_row long, tile_col long, bits long, blob binary"))


def saved(built: Built) -> Built:
    """The tiles written to the shared folder and read back, so that queries do not build them anew."""
    spec = built.spec
    tiles, cores = -(-spec.rows // spec.side) * -(-spec.cols // spec.side), built.tiles.sparkSession.sparkContext.defaultParallelism
    return Built(spec, built.kind, written(built.tiles.repartitionByRange(max(min(tiles, cores), tiles // TILES_PER_FILE), "tile_row", "tile_col"), built.kind))


def _loaded(kind: str, tile: dict):
    if tile["blob"] is None:
        raise ValueError(f"{kind} was refused for a tile")
    return CLASSES[kind].of(from_bytes(tile["blob"]))


def cells_of(built: Built, points: DataFrame) -> DataFrame:
    """qid, row, col, value of points inside the extents."""
    spec, s, kind, fields = built.spec, built.spec.side, built.kind, ["qid", "row", "col"]
    keyed = points.where(F.col("row").between(0, spec.rows - 1) & F.col("col").between(0, spec.cols - 1)).select(_div(F.col("row"), s).alias("tile_row"), _div(F.col("col"), s).alias("tile_col"), *fields)

    def run(batches):
        for tile, q in _walks(batches, fields):
            value = _loaded(kind, tile).cells(q["row"] % s, q["col"] % s)
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (q["qid"], q["row"], q["col"], value.astype(np.int64))], [*fields, "value"])

    return _met(Store(spec, built.tiles), keyed, fields).mapInArrow(run, "qid long, row long, col long, value long")


def _pairs(store: Store, windows: DataFrame) -> DataFrame:
    s = store.spec.side
    return _blocks(_clipped_windows(store, windows), *(_div(F.col(c), s) for c in ("r1", "r2", "c1", "c2"))).withColumnsRenamed({"br": "tile_row", "bc": "tile_col"})


def _in_extents(spec: Spec, q: dict, tile: dict) -> tuple[np.ndarray, int, int]:
    s = spec.side
    r0, c0 = tile["tile_row"] * s, tile["tile_col"] * s
    return _boxes(q, r0, c0, s), r0, c0


def _parts(boxes: np.ndarray) -> list[np.ndarray]:
    """Windows of about a million cells at a time, which bounds what a walk holds."""
    cells = np.cumsum((boxes[:, 1] - boxes[:, 0] + 1) * (boxes[:, 3] - boxes[:, 2] + 1))
    return np.split(np.arange(len(boxes)), np.flatnonzero(np.diff(cells >> 20)) + 1)


def windows_of(built: Built, windows: DataFrame) -> DataFrame:
    """qid, row, col of the cells in each window and range."""
    spec, kind, fields = built.spec, built.kind, ["qid", *BOUNDS]
    store = Store(spec, built.tiles)

    def run(batches):
        for tile, q in _walks(batches, fields):
            boxes, r0, c0 = _in_extents(spec, q, tile)
            made = _loaded(kind, tile)
            for part in _parts(boxes):
                lane, found = made.search_many(boxes[part], q["vb"][part], q["ve"][part])
                found = found + np.array([r0, r0, c0, c0])
                yield pa.RecordBatch.from_arrays([pa.array(q["qid"][part[lane]]), *(pa.array(found[:, k]) for k in range(4))], ["qid", "r1", "r2", "c1", "c2"])

    return _spread(_met(store, _pairs(store, windows), fields).mapInArrow(run, "qid long, r1 long, r2 long, c1 long, c2 long"))


def work_of(held: Store | Built, queries: DataFrame) -> DataFrame:
    """One row: queries (a query and tile each), cells found, nodes visited and CPU seconds of the structure alone.

    `queries` are points or windows. Reading, building and Spark's own work are outside the clock, and each structure
    takes all queries of a tile at once; so the seconds compare structures, as single processes would.
    """
    spec, s = held.spec, held.spec.side
    kind = held.kind if isinstance(held, Built) else "extrema"
    store = held if isinstance(held, Store) else Store(spec, held.tiles)
    points = "row" in queries.columns
    fields = ["qid", "row", "col"] if points else ["qid", *BOUNDS]
    keyed = queries.select(_div(F.col("row"), s).alias("tile_row"), _div(F.col("col"), s).alias("tile_col"), *fields) if points else _pairs(store, queries)

    def run(batches):
        for tile, q in _walks(batches, fields):
            tree, counters = tree_of(tile, spec) if kind == "extrema" else _loaded(kind, tile), {}
            boxes = None if points else _in_extents(spec, q, tile)[0]

            def once(counters=None):
                if points:
                    return len(tree.cells(q["row"] % s, q["col"] % s))
                found = 0
                for part in _parts(boxes):
                    _, box = tree.search_many(boxes[part], q["vb"][part], q["ve"][part], counters)
                    found += int(((box[:, 1] - box[:, 0] + 1) * (box[:, 3] - box[:, 2] + 1)).sum())
                return found

            found = once(counters)  # counts nodes, and pays for memory
            begin = time.process_time()
            once()
            best = time.process_time() - begin
            yield pa.RecordBatch.from_arrays([pa.array([len(q["qid"])]), pa.array([found]), pa.array([counters.get("visited", 0)]), pa.array([best])], ["queries", "found", "visited", "seconds"])

    done = _met(store, keyed, fields).mapInArrow(run, "queries long, found long, visited long, seconds double")
    return done.agg(F.lit(kind).alias("kind"), *(F.sum(c).alias(c) for c in ("queries", "found", "visited", "seconds")))


def baseline_cells(cells: DataFrame, spec: Spec, kind: str, points: DataFrame) -> DataFrame:
    """cells_of() a structure that is built for it."""
    return cells_of(saved(build(cells, spec, kind)), points)


def baseline_windows(cells: DataFrame, spec: Spec, kind: str, windows: DataFrame) -> DataFrame:
    """windows_of() a structure that is built for it."""
    return windows_of(saved(build(cells, spec, kind)), windows)


def neighbours(cells: DataFrame, spec: Spec, nodes: DataFrame, incoming: bool = False) -> DataFrame:
    """node, neighbour: the graph whose adjacency matrix is the 0/1 raster; a row's ones go out, a column's come in."""
    whole = {"r1": 0, "r2": spec.rows - 1, "c1": 0, "c2": spec.cols - 1, "vb": 1, "ve": 1}
    own = ("c1", "c2") if incoming else ("r1", "r2")
    asked = nodes.select(F.col("node").cast("long").alias("qid"), *((F.col("node").cast("long") if c in own else F.lit(v).cast("long")).alias(c) for c, v in whole.items()))
    found = baseline_windows(cells, spec, "binary", asked)
    return found.select(F.col("qid").alias("node"), F.col("row" if incoming else "col").alias("neighbour"))


def baseline_bits(cells: DataFrame, spec: Spec, kind: str) -> DataFrame:
    """kind, bits, status: size over all tiles; status is skipped where the structure is refused."""
    sizes = build(cells, spec, kind).tiles.select("bits")
    return sizes.agg(F.sum("bits").alias("bits"), F.max(F.col("bits").isNull()).alias("refused")).select(F.lit(kind).alias("kind"), "bits", F.when(F.col("refused"), "skipped").otherwise("built").alias("status"))


def threshold_forest_bits(nodes: DataFrame, levels: int, k: int = 2) -> DataFrame:
    """bits of the whole raster's forest, from the nodes alone: a node is mixed for every value from its minimum up to below its maximum.

    Each such node has k^2 children with a bit (a colour bit more if uniform and above the cells).
    """
    order = ranked(nodes.where(F.col("vmin") == F.col("vmax")).select(F.col("vmin").alias("value")).distinct())
    inner = nodes.where((F.col("level") < levels) & F.col("mixed"))
    span = inner.join(order.toDF("vmin", "low"), "vmin").join(order.toDF("vmax", "high"), "vmax").select("level", (F.col("high") - F.col("low")).alias("n"))
    # children of a mixed node at an inner level are mixed or uniform: uniform ones have a colour bit
    below = F.sum(F.when(F.col("level") > 0, F.col("n")).otherwise(0))
    children, inside = F.sum(F.col("n") * (k * k)), F.sum(F.when(F.col("level") < levels - 1, F.col("n") * (k * k)).otherwise(0))
    return span.agg(F.coalesce(children + inside - below, F.lit(0)).cast("long").alias("bits"))


def value_cube_bits(cells: DataFrame, rows: int, cols: int, k: int = 2) -> DataFrame:
    """bits of the whole raster's cube: k^3 for every non-empty block above the cells, root included. `cells` must be dense."""
    values = cells.select("value").distinct()
    order = ranked(values)
    side = 1
    while side < max(rows, cols, values.count()):
        side *= k
    at = cells.join(order, "value").select(F.col("row").alias("a"), F.col("col").alias("b"), F.col("rank").alias("c"))
    out = None
    while side > 1:
        at = at.select(*(_div(F.col(x), k).alias(x) for x in "abc")).distinct()
        count = at.agg((F.count(F.lit(1)) * k**3).alias("n"))
        out = count if out is None else out.unionByName(count)
        side //= k
    return out.agg(F.sum("n").cast("long").alias("bits"))


def brute_cells(cells: DataFrame, points: DataFrame) -> DataFrame:
    return points.join(cells, ["row", "col"], "left").select("qid", "row", "col", F.coalesce("value", F.lit(0)).alias("value"))


def brute_windows(dense: DataFrame, windows: DataFrame) -> DataFrame:
    """Nested loop over every cell: ground truth for small inputs."""
    w = F.broadcast(windows)
    return dense.join(w, F.col("row").between(F.col("r1"), F.col("r2")) & F.col("col").between(F.col("c1"), F.col("c2")) & F.col("value").between(F.col("vb"), F.col("ve"))).select("qid", "row", "col")
