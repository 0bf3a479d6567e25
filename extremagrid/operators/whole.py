"""The sequences of the whole raster's tree, put together from the crown and the tiles' blobs; and parts of a raster as rasters."""

from __future__ import annotations

from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.relational import pyramid, with_parent
from ..plans.schedule import Fanouts
from .query import BOUNDS, _walked_cells
from .store import Spec, Store, encode_tiles, tree_of

STREAM = "component string, level int, path long, i long, v long"


def assemble(store: Store) -> DataFrame:
    """component (shape, maxgap, mingap), pos, v: the three sequences of one tree over the whole raster.

    A level inside tiles is the tiles' parts of it in the order of their paths; a tile's gaps are relative to parents
    inside it already. Levels down to the tiles' roots come from the crown.
    """
    spec = store.spec
    top, deep = len(spec.crown.levels), len(spec.whole.levels)
    blocks = store.index.select(F.col("tile_row").alias("row"), F.col("tile_col").alias("col"), F.col("vmin").alias("lo"), F.col("vmax").alias("hi"))
    nodes = with_parent(pyramid(blocks, spec.crown), spec.crown)
    part = lambda name, rows, v: rows.select(F.lit(name).alias("component"), "level", "path", F.lit(0).cast("long").alias("i"), v.cast("long").alias("v"))
    inner = nodes.where(F.col("level") < deep)
    minimum = {"parent": F.col("vmin") - F.col("pmin"), "own": F.col("vmax") - F.col("vmin"), "own_minus_one": F.col("vmax") - F.col("vmin") - 1}[spec.codec.min_base]
    above = part("shape", inner, F.col("mixed")).unionByName(part("maxgap", nodes, F.col("pmax") - F.col("vmax"))).unionByName(part("mingap", inner.where("mixed"), minimum))

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                tree = tree_of(row, spec)
                if tree.flat:
                    continue
                maxima, minima, shape = tree.maxima.decode(), tree.minima.decode(), tree.shape[np.arange(tree.shape.n)].astype(np.int64)
                for level in range(len(tree.fanouts)):
                    last = level + 1 == len(tree.fanouts)
                    a, b = tree.starts[level], len(maxima) if last else tree.starts[level + 1]
                    parts = {"maxgap": maxima[a:b]} | ({} if last else {"shape": shape[a:b], "mingap": minima[tree.ones[level] : tree.ones[level + 1]]})
                    for name, v in parts.items():
                        n = len(v)
                        yield pa.RecordBatch.from_arrays([pa.array([name] * n, pa.string()), pa.array(np.full(n, top + 1 + level, np.int32)), pa.array(np.full(n, row["tile_path"])), pa.array(np.arange(n)), pa.array(v)], ["component", "level", "path", "i", "v"])

    rows = above.unionByName(store.tiles.mapInArrow(run, STREAM))
    counts = rows.groupBy("component", "level", "path").agg(F.count(F.lit(1)).alias("n"))  # a row for each level of a tile, or block above
    ahead = F.coalesce(F.sum("n").over(Window.partitionBy("component").orderBy("level", "path").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return rows.join(counts.select("component", "level", "path", ahead.alias("base")), ["component", "level", "path"]).select("component", (F.col("base") + F.col("i")).alias("pos"), "v")


def crop(store: Store, r1: int, r2: int, c1: int, c2: int) -> Store:
    """The window (bounds inclusive, clipped to the extents) as a raster of its own, in tiles of the same form.

    If its first corner is a tile's, tiles that lie wholly inside stay as they are; all others are walked and encoded anew.
    """
    spec, s = store.spec, store.spec.side
    r1, r2, c1, c2 = max(0, r1), min(spec.rows - 1, r2), max(0, c1), min(spec.cols - 1, c2)
    if r1 > r2 or c1 > c2:
        raise ValueError("the window has no cell")
    rows, cols = r2 - r1 + 1, c2 - c1 + 1
    levels = spec.crown.levels
    while levels and prod(levels[1:]) * s >= max(rows, cols):
        levels = levels[1:]
    part = Spec(rows, cols, Fanouts(levels), spec.tile, spec.codec, spec.pad)
    top, left = F.col("tile_row") * s, F.col("tile_col") * s
    met = (top <= r2) & (top + s > r1) & (left <= c2) & (left + s > c1)
    aligned = r1 % s == 0 and c1 % s == 0
    whole = F.lit(aligned) & (top >= r1) & (top + s - 1 <= r2) & (left >= c1) & (left + s - 1 <= c2)
    bounds = zip(BOUNDS, (r1, r2, c1, c2, -(1 << 63), (1 << 63) - 1))
    pairs = store.index.where(met & ~whole).select("tile_row", "tile_col", F.lit(0).cast("long").alias("qid"), *(F.lit(v).cast("long").alias(n) for n, v in bounds))
    moved = _walked_cells(store, pairs).select((F.col("row") - r1).alias("row"), (F.col("col") - c1).alias("col"), "value")
    kept = store.tiles.where(whole).withColumns({"tile_row": F.col("tile_row") - r1 // s, "tile_col": F.col("tile_col") - c1 // s})
    kept = kept.withColumn("tile_path", part.path(F.col("tile_row") * s, F.col("tile_col") * s))
    fresh = encode_tiles(moved, part).tiles.join(kept.select("tile_row", "tile_col"), ["tile_row", "tile_col"], "left_anti")
    return Store(part, kept.unionByName(fresh))
