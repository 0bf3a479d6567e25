"""Tiles: the encoded raster as a table of one row a tile, with an index of extremes.

The crown (levels above tiles) is a chain of aggregates over the index, and stands in a table
of its own beside the tiles, so that searches go down from it. A uniform tile has no blobs but
always a row, so that a search for 0 finds absent cells too.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.splitcodes import histogram, slc_widths
from ..plans.schedule import Fanouts, _div
from ..shared import fresh_path
from .tree import Codec, ExtremaTree, encode, sequences

TILE = "tile_path long, tile_row long, tile_col long, vmin long, vmax long, vmin_real long, vmax_real long, n_cells long, shape binary, maxgap binary, mingap binary, starts array<long>, ones array<long>"
INDEX = ["tile_path", "tile_row", "tile_col", "vmin", "vmax", "vmin_real", "vmax_real", "n_cells"]

CROWN = "level int, path long, vmin long, vmax long, vmin_real long, vmax_real long, n_cells long"
#: Cells that a task packs before they move.
PACK_CELLS = 1 << 18
#: About 100 MB a file at a byte or two a cell and 256 cells a side.
TILES_PER_FILE = 1024


@dataclass(frozen=True)
class Spec:
    """Extents, fan-outs (crown and tile) and codec of a stored raster."""

    rows: int
    cols: int
    crown: Fanouts
    tile: Fanouts
    codec: Codec = field(default_factory=Codec)
    pad: str = "zero"

    @property
    def side(self) -> int:
        """Side of a tile."""
        return self.tile.side

    @property
    def whole(self) -> Fanouts:
        return Fanouts(self.crown.levels + self.tile.levels)

    def path(self, row, col):
        return self.whole.path(row, col, len(self.crown.levels))


@dataclass(frozen=True)
class Store:
    """Tiles, and the crown's table where the store has been written (else it is aggregated anew for each use)."""

    spec: Spec
    tiles: DataFrame
    above: DataFrame | None = None

    @property
    def crown(self) -> DataFrame:
        return crown(self) if self.above is None else self.above

    @property
    def index(self) -> DataFrame:
        """Extremes of tiles; reading it touches no blob column."""
        return self.tiles.select(*INDEX)


def spec_of(rows: int, cols: int, fanouts: Fanouts, tile_side: int = 256, codec: Codec | None = None, pad: str = "zero") -> Spec:
    return Spec(rows, cols, *fanouts.tile(tile_side), codec or Codec(), pad)


def fill(r: np.ndarray, c: np.ndarray, value: np.ndarray, side: int, height: int, width: int, pad: str = "zero") -> np.ndarray:
    """The tile's square from its cells (r, c inside the tile). Of cells at one place, the greatest value counts."""
    out = np.zeros((side, side), np.int64)
    order = np.argsort(value, kind="stable")
    out[r[order], c[order]] = value[order]
    if pad == "edge":  # repeat the last real row and column
        out[:, width:] = out[:, width - 1 : width]
        out[height:, :] = out[height - 1 : height, :]
    return out


def in_tiles(cells: DataFrame, spec: Spec) -> DataFrame:
    """tile_row, tile_col, at, value: cells packed into a row for each task and tile (places and values as bytes).

    Every tile that meets the extents has a row, so that tiles without cells are there too. The number of partitions
    is set, since encoding a tile costs far more than its packed bytes would tell adaptive execution.
    """
    s = spec.side
    parts = int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    down, across = -(-spec.rows // s), -(-spec.cols // s)
    row, col = F.col("row").cast("long"), F.col("col").cast("long")
    inside = cells.where((row >= 0) & (row < spec.rows) & (col >= 0) & (col < spec.cols)).select(row.alias("row"), col.alias("col"), F.coalesce(F.col("value").cast("long"), F.lit(0)).alias("value"))

    def packed(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        row, col, value = (np.concatenate([b.column(c).to_numpy() for b in held]) for c in ("row", "col", "value"))
        tile = row // s * across + col // s
        order = np.argsort(tile, kind="stable")
        tile, at, value = tile[order], (row % s * s + col % s)[order].astype("<u4"), value[order]
        ends = [*(np.flatnonzero(np.diff(tile)) + 1).tolist(), len(tile)]
        starts = [0, *ends[:-1]]
        keys = tile[starts]
        blobs = ([x[a:b].tobytes() for a, b in zip(starts, ends)] for x in (at, value))
        return pa.RecordBatch.from_arrays([pa.array(keys // across), pa.array(keys % across), *(pa.array(b, pa.binary()) for b in blobs)], ["tile_row", "tile_col", "at", "value"])

    def run(batches):
        held, n = [], 0
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            n += batch.num_rows
            if n >= PACK_CELLS:
                yield packed(held)
                held, n = [], 0
        if n:
            yield packed(held)

    marks = cells.sparkSession.range(down * across).select(_div(F.col("id"), across).alias("tile_row"), F.pmod("id", F.lit(across)).alias("tile_col"), F.unhex(F.lit("")).alias("at"), F.unhex(F.lit("")).alias("value"))
    return inside.mapInArrow(run, "tile_row long, tile_col long, at binary, value binary").unionByName(marks).repartition(parts, "tile_row", "tile_col")


def matrix_of(table: pa.Table, spec: Spec) -> tuple[np.ndarray, int, int, int, int]:
    """A tile's square from its rows of in_tiles(), its place, and how much of it is real."""
    s = spec.side
    tr, tc = table.column("tile_row")[0].as_py(), table.column("tile_col")[0].as_py()
    height, width = min(s, spec.rows - tr * s), min(s, spec.cols - tc * s)
    at = np.frombuffer(b"".join(table.column("at").to_pylist()), "<u4").astype(np.int64)
    value = np.frombuffer(b"".join(table.column("value").to_pylist()), "<i8")
    return fill(at // s, at % s, value, s, height, width, spec.pad), tr, tc, height, width


def encode_tiles(cells: DataFrame, spec: Spec) -> Store:
    """Encode cells (row, col, value; absent or null: 0; negative values as they are) with one exchange by tile.

    Cells move packed. Of several cells at one place, the greatest value counts. Values may differ by less than 2^63.
    """
    s = spec.side

    def run(table: pa.Table) -> pa.Table:
        matrix, tr, tc, height, width = matrix_of(table, spec)
        q = sequences(matrix, spec.tile.levels, spec.codec.min_base)
        real = matrix[:height, :width]
        shape, maxgap, mingap = encode(q, spec.codec)
        row = {"tile_path": 0, "tile_row": tr, "tile_col": tc, "vmin": q["vmin"], "vmax": q["vmax"], "vmin_real": int(real.min()), "vmax_real": int(real.max()), "n_cells": height * width, "shape": shape, "maxgap": maxgap, "mingap": mingap, "starts": q["starts"], "ones": q["ones"]}
        return pa.Table.from_pylist([row], schema=_arrow_schema())

    done = in_tiles(cells, spec).groupBy("tile_row", "tile_col").applyInArrow(run, TILE)
    return Store(spec, done.withColumn("tile_path", spec.path(F.col("tile_row") * s, F.col("tile_col") * s)))


def with_global_widths(cells: DataFrame, spec: Spec) -> Spec:
    """The spec with the widths that are best for all tiles' gaps together; their bit lengths are counted in the tiles."""
    def run(table: pa.Table) -> pa.Table:
        q = sequences(matrix_of(table, spec)[0], spec.tile.levels, spec.codec.min_base)
        rows = [(name, bits, n) for name in ("maxima", "minima") for bits, n in histogram(q[name]).items()] if len(q["maxima"]) else []
        return pa.table({"component": pa.array([r[0] for r in rows], pa.string()), "bits": pa.array([r[1] for r in rows], pa.int64()), "n": pa.array([r[2] for r in rows], pa.int64())})

    counts = in_tiles(cells, spec).groupBy("tile_row", "tile_col").applyInArrow(run, "component string, bits long, n long").groupBy("component", "bits").agg(F.sum("n").alias("n")).collect()  # 128 rows at most
    best = {name: tuple(slc_widths({r["bits"]: r["n"] for r in counts if r["component"] == name}, spec.codec.max_levels)) for name in ("maxima", "minima")}
    return replace(spec, codec=replace(spec.codec, max_widths=best["maxima"] or None, min_widths=best["minima"] or None))


def _arrow_schema() -> pa.Schema:
    longs = [(n, pa.int64()) for n in INDEX]
    return pa.schema([*longs, ("shape", pa.binary()), ("maxgap", pa.binary()), ("mingap", pa.binary()), ("starts", pa.list_(pa.int64())), ("ones", pa.list_(pa.int64()))])


def tree_of(row: dict, spec: Spec) -> ExtremaTree:
    return ExtremaTree(spec.tile.levels, row["vmin"], row["vmax"], row["shape"], row["maxgap"], row["mingap"], row["starts"] or [], row["ones"] or [], spec.codec.min_base)


def write(store: Store, path: str) -> None:
    """Tiles (path/tiles) sorted by path, so that files hold neighbours and statistics prune, and the crown (path/crown).

    Files of TILES_PER_FILE tiles; a small raster gets a file for each core, so that walks run side by side.
    """
    spark = store.tiles.sparkSession
    tiles, cores = -(-store.spec.rows // store.spec.side) * -(-store.spec.cols // store.spec.side), spark.sparkContext.defaultParallelism
    store.tiles.repartitionByRange(max(min(tiles, cores), tiles // TILES_PER_FILE), F.col("tile_path")).sortWithinPartitions("tile_path").write.mode("overwrite").parquet(f"{path}/tiles")
    above = crown(Store(store.spec, spark.read.schema(TILE).parquet(f"{path}/tiles")))
    above.coalesce(max(1, tiles // 1_000_000)).write.mode("overwrite").parquet(f"{path}/crown")


def read(spark: SparkSession, path: str, spec: Spec) -> Store:
    return Store(spec, spark.read.schema(TILE).parquet(f"{path}/tiles"), spark.read.schema(CROWN).parquet(f"{path}/crown"))


def saved(store: Store, name: str = "store") -> Store:
    """The store, written to the shared folder and read back."""
    path = fresh_path(store.tiles.sparkSession, name)
    write(store, path)
    return read(store.tiles.sparkSession, path, store.spec)


def upsert(store: Store, changed: DataFrame) -> Store:
    """The store with changed cells (row, col, value): only tiles that they touch are decoded and encoded anew."""
    keys, again = reencoded(store, changed)
    return Store(store.spec, store.tiles.join(keys, ["tile_row", "tile_col"], "left_anti").unionByName(again))


def reencoded(store: Store, changed: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Keys of the tiles that changed cells (row, col, value) touch, and these tiles with the changes."""
    s, spec = store.spec.side, store.spec
    changed = changed.where((F.col("row") >= 0) & (F.col("row") < spec.rows) & (F.col("col") >= 0) & (F.col("col") < spec.cols))
    keys = changed.select(_div(F.col("row").cast("long"), s).alias("tile_row"), _div(F.col("col").cast("long"), s).alias("tile_col")).distinct()
    touched = Store(store.spec, store.tiles.join(keys, ["tile_row", "tile_col"], "left_semi"))
    old = decode(touched)
    fresh = changed.groupBy("row", "col").agg(F.max("value").alias("new"))
    cells = old.join(fresh, ["row", "col"], "full").select("row", "col", F.coalesce("new", "value").alias("value"))
    return keys, encode_tiles(cells, store.spec).tiles.join(keys, ["tile_row", "tile_col"], "left_semi")


def decode(store: Store) -> DataFrame:
    """All cells of the extents: row, col, value."""
    spec, s = store.spec, store.spec.side

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                height, width = min(s, spec.rows - row["tile_row"] * s), min(s, spec.cols - row["tile_col"] * s)
                full = tree_of(row, spec).decode()[:height, :width]
                r, c = np.indices(full.shape)
                yield pa.RecordBatch.from_arrays([pa.array((r + row["tile_row"] * s).ravel()), pa.array((c + row["tile_col"] * s).ravel()), pa.array(full.ravel())], ["row", "col", "value"])

    return store.tiles.mapInArrow(run, "row long, col long, value long")


def crown(store: Store) -> DataFrame:
    """Blocks above tiles: level (0: root), path, vmin, vmax (padding included), vmin_real, vmax_real, n_cells (of the extents).

    The lowest level is the tiles' own roots. Each level is aggregated from the one below it.
    """
    spec = store.spec
    out, below = None, len(spec.crown.levels)
    part = store.index.select("tile_path", "vmin", "vmax", "vmin_real", "vmax_real", "n_cells")
    for level in range(below, -1, -1):
        if level < below:
            k2 = spec.crown.levels[level] ** 2
            agg = part.groupBy(_div(F.col("tile_path"), k2).alias("tile_path")).agg(F.min("vmin").alias("vmin"), F.max("vmax").alias("vmax"), F.min("vmin_real").alias("vmin_real"), F.max("vmax_real").alias("vmax_real"), F.sum("n_cells").alias("n_cells"), F.count(F.lit(1)).alias("n"))
            short = F.col("n") < k2
            part = agg.select("tile_path", F.when(short, F.least("vmin", F.lit(0))).otherwise(F.col("vmin")).alias("vmin"), F.when(short, F.greatest("vmax", F.lit(0))).otherwise(F.col("vmax")).alias("vmax"), "vmin_real", "vmax_real", "n_cells")
        rows = part.select(F.lit(level).alias("level"), F.col("tile_path").alias("path"), "vmin", "vmax", "vmin_real", "vmax_real", "n_cells")
        out = rows if out is None else out.unionByName(rows)
    return out


def space_report(store: Store) -> DataFrame:
    """component, bits: the parts of the encoding, summed over tiles, and the plain form's 32 bits a cell."""
    spec = store.spec

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                size = tree_of(row, spec).size_bits() | {"plain32": 32 * row["n_cells"]}
                yield pa.RecordBatch.from_arrays([pa.array(list(size)), pa.array(list(size.values()), pa.int64())], ["component", "bits"])

    return store.tiles.mapInArrow(run, "component string, bits long").groupBy("component").agg(F.sum("bits").alias("bits"))


def stream_lengths(store: Store) -> DataFrame:
    """tile_path, shape_len, max_len, min_len: lengths of the three sequences of each tile."""
    spec = store.spec

    def run(batches):
        for batch in batches:
            rows = []
            for row in batch.to_pylist():
                t = tree_of(row, spec)
                rows.append((row["tile_path"], 0, 0, 0) if t.flat else (row["tile_path"], t.shape.n, t.maxima.n, t.minima.n))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)] if rows else [pa.array([], pa.int64())] * 4, ["tile_path", "shape_len", "max_len", "min_len"])

    return store.tiles.mapInArrow(run, "tile_path long, shape_len long, max_len long, min_len long")
