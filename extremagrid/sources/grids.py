"""Text grids: elevation tiles as they are published, a header and a line of numbers for each row of cells.

A folder of such files, each with the place of its first corner, is read as one raster, with adjacent tiles joined; a
raster can be written as such a folder.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.values import quantise

#: Names of the header's lines. Rows stand from north to south; the corner is the south-west one, in units of cells times cellsize.
HEADER = ("ncols", "nrows", "xllcorner", "yllcorner", "cellsize", "nodata_value")


def _header(lines: Column, name: str) -> Column:
    """A header line's number; files may leave nodata_value out."""
    found = F.get(F.filter(F.slice(lines, 1, len(HEADER)), lambda x: F.lower(F.trim(x)).startswith(name)), F.lit(0))
    return F.element_at(F.split(F.trim(found), r"\s+"), 2).cast("double")


def read_grids(spark: SparkSession, path: str, rows: int, decimals: int = 0, offset: int = 0, glob: str = "*.asc") -> DataFrame:
    """row, col, value of all cells of the files in `path`, quantised; no-data cells and unreadable numbers are null.

    `rows` is the height of the joined raster, whose south-west corner is (0, 0). A file is read by one task, so it
    is a tile of bounded size; cells where tiles overlap come more than once.
    """
    text = spark.read.text(path, wholetext=True, pathGlobFilter=glob, recursiveFileLookup=True)
    lines = text.select(F.split(F.rtrim(F.col("value"), F.lit("\n\r ")), r"\r?\n").alias("lines"))
    told = lines.select("lines", *(_header(F.col("lines"), name).alias(name) for name in HEADER))
    place = lambda c: F.round(F.col(c) / F.col("cellsize")).cast("long")
    body = told.select(place("xllcorner").alias("left"), (F.lit(rows) - place("yllcorner") - F.col("nrows").cast("long")).alias("top"), "nodata_value", F.filter("lines", lambda x: ~F.trim(x).rlike("^[A-Za-z]")).alias("body"))
    by_row = body.select("left", "top", "nodata_value", F.posexplode("body").alias("at", "line"))
    cells = by_row.select((F.col("top") + F.col("at")).alias("row"), "left", "nodata_value", F.posexplode(F.split(F.trim("line"), r"\s+")).alias("k", "said"))
    number = F.col("said").try_cast("decimal(30,10)")
    value = F.when(F.col("nodata_value").isNull() | (number != F.col("nodata_value").cast("decimal(30,10)")), quantise(number, decimals, offset))
    return cells.select("row", (F.col("left") + F.col("k")).alias("col"), value.alias("value"))


def write_grids(cells: DataFrame, path: str, rows: int, cols: int, side: int, nodata: int = -9999) -> None:
    """Cells (row, col, value; absent or null: no data) as files (*.txt) of side x side cells, one for each tile that has data.

    Of cells at one place, the greatest value counts.
    """
    s = F.lit(side).cast("long")
    div = lambda a, b: F.call_function("div", a, b)
    once = cells.groupBy(F.col("row").cast("long").alias("row"), F.col("col").cast("long").alias("col")).agg(F.max("value").cast("long").alias("value"))
    keyed = once.where(F.col("row").between(0, rows - 1) & F.col("col").between(0, cols - 1) & F.col("value").isNotNull()).withColumns({"tr": div(F.col("row"), s), "tc": div(F.col("col"), s)})
    held = keyed.groupBy("tr", "tc").agg(F.map_from_entries(F.collect_list(F.struct(((F.col("row") % s) * s + F.col("col") % s).alias("at"), "value"))).alias("cells"))
    height, width = F.least(s, F.lit(rows) - F.col("tr") * s), F.least(s, F.lit(cols) - F.col("tc") * s)
    line = lambda r: F.array_join(F.transform(F.sequence(F.lit(0).cast("long"), F.col("width") - 1), lambda c: F.coalesce(F.try_element_at(F.col("cells"), r * s + c), F.lit(nodata).cast("long")).cast("string")), " ")
    sized = held.select("tr", "tc", "cells", height.alias("height"), width.alias("width"))
    header = F.concat_ws("\n", *(F.concat(F.lit(f"{name} "), value.cast("string")) for name, value in zip(HEADER, (F.col("width"), F.col("height"), F.col("tc") * s, F.lit(rows) - F.col("tr") * s - F.col("height"), F.lit(1), F.lit(nodata)))))
    body = F.array_join(F.transform(F.sequence(F.lit(0).cast("long"), F.col("height") - 1), line), "\n")
    texts = sized.select(F.concat_ws("\n", header, body).alias("value"), F.concat_ws("_", F.lit("tile"), "tr", "tc").alias("tile"))
    texts.repartition("tile").write.partitionBy("tile").option("lineSep", "\n").text(path)
