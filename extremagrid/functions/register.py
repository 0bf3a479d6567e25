"""SQL functions over tiles and columns: a tile's cells as a table, one cell of a tile, and an aggregate that packs numbers."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators.store import Spec


def register(spark: SparkSession, spec: Spec) -> None:
    """Registers for tiles of this spec (`tile` stands for vmin, vmax, shape, maxgap, mingap, starts, ones)

    tile_cells(tile_row, tile_col, tile)    table function, for LATERAL: a tile's cells in the extents
    cell_at(tile, r, c)                     value of the cell at a place inside the tile
    slc_pack(x)                             aggregate: a group's non-negative numbers in split-level codes; null counts as 0
    slc_get(codes, at)                      the number at a place of what slc_pack() gives, in the order that it met them
    slc_take(codes, places)                 the numbers at an array of places, so that the codes move once for all of them
    slc_size(codes)                         how many numbers they hold
    """
    from ..operators.tree import ExtremaTree
    from .splitcodes import SplitCodes

    s, levels, base = spec.side, spec.tile.levels, spec.codec.min_base

    class TileCells:
        def eval(self, tile_row: int, tile_col: int, vmin: int, vmax: int, shape: bytes, maxgap: bytes, mingap: bytes, starts: list, ones: list):
            tree = ExtremaTree(levels, vmin, vmax, shape, maxgap, mingap, starts or [], ones or [], base)
            real = tree.decode()[: max(0, spec.rows - tile_row * s), : max(0, spec.cols - tile_col * s)]
            for r, line in enumerate(real.tolist(), tile_row * s):
                for c, value in enumerate(line, tile_col * s):
                    yield r, c, value

    @F.pandas_udf("long")
    def cell_at(vmin: pd.Series, vmax: pd.Series, shape: pd.Series, maxgap: pd.Series, mingap: pd.Series, starts: pd.Series, ones: pd.Series, r: pd.Series, c: pd.Series) -> pd.Series:
        out, tree, last = [], None, None
        for low, high, bits, top, bottom, begins, marks, i, j in zip(vmin, vmax, shape, maxgap, mingap, starts, ones, r, c):
            if tree is None or (low, high, bits, top, bottom) != last:
                tree, last = ExtremaTree(levels, low, high, bits, top, bottom, list(begins), list(marks), base), (low, high, bits, top, bottom)
            out.append(int(tree.cells([i], [j])[0]))
        return pd.Series(out, dtype="int64")

    @F.pandas_udf("binary")
    def slc_pack(x: pd.Series) -> bytes:
        return SplitCodes(x.fillna(0).to_numpy("uint64")).to_bytes()

    @F.pandas_udf("long")
    def slc_get(codes: pd.Series, at: pd.Series) -> pd.Series:
        return pd.Series([int(SplitCodes.from_bytes(data).get([k])[0]) for data, k in zip(codes, at)], dtype="int64")

    @F.pandas_udf("array<long>")
    def slc_take(codes: pd.Series, places: pd.Series) -> pd.Series:
        return pd.Series([SplitCodes.from_bytes(data).get(at) for data, at in zip(codes, places)], dtype="object")

    @F.pandas_udf("long")
    def slc_size(codes: pd.Series) -> pd.Series:
        return pd.Series([SplitCodes.from_bytes(data).n for data in codes], dtype="int64")

    spark.udtf.register("tile_cells", F.udtf(TileCells, returnType="row long, col long, value long", useArrow=True))
    for name, function in (("cell_at", cell_at), ("slc_pack", slc_pack), ("slc_get", slc_get), ("slc_take", slc_take), ("slc_size", slc_size)):
        spark.udf.register(name, function)
