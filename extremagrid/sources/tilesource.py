"""spark.read.format("extrematiles"): cells of a stored raster, with filters pushed down to tiles.

Options: path (a folder of tile files, as a URI of any file system that Arrow reaches, such as file, hdfs or s3), rows,
cols, levels (fan-outs of a tile, comma-separated), min_base. Filters on row, col and value prune files'
tiles by their index columns and cells inside tiles; Spark applies them again.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

LOWEST, HIGHEST = -(1 << 63), (1 << 63) - 1


def located(path: str) -> tuple[fs.FileSystem, str]:
    """The file system of a URI (or of a local path), and the path in it."""
    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path)


class TileFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class TileReader(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options
        self.bounds = {c: [LOWEST, HIGHEST] for c in ("row", "col", "value")}

    def pushFilters(self, filters):  # noqa: N802  (name given by Spark)
        for f in filters:
            name = f.attribute[0] if hasattr(f, "attribute") and len(f.attribute) == 1 else None
            if name in self.bounds and isinstance(getattr(f, "value", None), int):
                low, high = self.bounds[name]
                if isinstance(f, (EqualTo, GreaterThanOrEqual)):
                    low = max(low, f.value)
                if isinstance(f, GreaterThan):
                    low = max(low, f.value + 1)
                if isinstance(f, (EqualTo, LessThanOrEqual)):
                    high = min(high, f.value)
                if isinstance(f, LessThan):
                    high = min(high, f.value - 1)
                self.bounds[name] = [low, high]
            yield f  # Spark applies each again

    def partitions(self):
        where, folder = located(self.options["path"])
        files = where.get_file_info(fs.FileSelector(folder, recursive=True))
        return [TileFile(f.path) for f in sorted(files, key=lambda f: f.path) if f.is_file and f.path.endswith(".parquet")] or [TileFile("")]

    def read(self, partition):
        from ..operators.tree import ExtremaTree

        if not partition.path:
            return
        levels = tuple(int(x) for x in self.options["levels"].split(",") if x)
        s = int(np.prod(levels)) if levels else 1
        rows, cols = int(self.options["rows"]), int(self.options["cols"])
        (r1, r2), (c1, c2), (vb, ve) = (self.bounds[c] for c in ("row", "col", "value"))
        r1, r2, c1, c2 = max(0, r1), min(rows - 1, r2), max(0, c1), min(cols - 1, c2)
        if r1 > r2 or c1 > c2 or vb > ve:
            return
        keep = [("tile_row", ">=", r1 // s), ("tile_row", "<=", r2 // s), ("tile_col", ">=", c1 // s), ("tile_col", "<=", c2 // s), ("vmax_real", ">=", vb), ("vmin_real", "<=", ve)]
        for t in pq.read_table(partition.path, filters=keep, filesystem=located(self.options["path"])[0]).to_pylist():
            tree = ExtremaTree(levels, t["vmin"], t["vmax"], t["shape"], t["maxgap"], t["mingap"], t["starts"] or [], t["ones"] or [], self.options.get("min_base", "parent"))
            r0, c0 = t["tile_row"] * s, t["tile_col"] * s
            box = np.array([[max(0, r1 - r0), min(s - 1, r2 - r0), max(0, c1 - c0), min(s - 1, c2 - c0)]], np.int64)
            _, r, c, value = tree.values_in(box, np.array([vb]), np.array([ve]))
            yield pa.RecordBatch.from_arrays([pa.array(r + r0), pa.array(c + c0), pa.array(value)], ["row", "col", "value"])


class ExtremaTiles(DataSource):
    @classmethod
    def name(cls):
        return "extrematiles"

    def schema(self):
        return "row long, col long, value long"

    def reader(self, schema):
        return TileReader(dict(self.options))
