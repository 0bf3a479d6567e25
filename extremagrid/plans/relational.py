"""The tree as relations: nodes by level, streams of bits and gaps, lookup and search by joins.

No blobs and no Python: these twins check the encoded form, and answer where SQL is wanted.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..shared import written
from .schedule import Fanouts, _div

#: Paths that one window numbers; counts of such pieces give the offsets between them.
PIECE = 65536


def pyramid(cells: DataFrame, fanouts: Fanouts) -> DataFrame:
    """Present nodes: level, path, row0, col0, side, vmin, vmax, mixed. Absent cells and padding are 0.

    A node is present iff its parent is mixed (all above it are mixed then too), so children are made from
    the mixed aggregates of the level above and meet those of their own, without a chain of joins; levels are
    aggregated from one another, not from the cells, and each is written once, so that plans grow with the
    levels and not with their square. Cells that are blocks themselves have columns lo and hi in place of value.
    """
    side = 1
    low, high = ("lo", "hi") if "lo" in cells.columns else ("value", "value")
    at = cells.select(F.col("row").cast("long").alias("r"), F.col("col").cast("long").alias("c"), F.col(low).alias("lo"), F.col(high).alias("hi"), F.lit(1).cast("long").alias("n"))
    levels = [at]
    for k in reversed(fanouts.levels):
        side *= k
        full = side * side
        grouped = levels[0].groupBy(_div(F.col("r"), k).alias("r"), _div(F.col("c"), k).alias("c")).agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("n").alias("n"))
        short = F.col("n") < full
        grouped = grouped.select("r", "c", F.when(short, F.least("lo", F.lit(0))).otherwise(F.col("lo")).alias("lo"), F.when(short, F.greatest("hi", F.lit(0))).otherwise(F.col("hi")).alias("hi"), "n")
        levels.insert(0, written(grouped, "blocks"))
    side = fanouts.side
    out = levels[0].select(F.lit(0).alias("level"), F.lit(0).cast("long").alias("path"), "r", "c", F.lit(side).cast("long").alias("side"), F.col("lo").alias("vmin"), F.col("hi").alias("vmax"))
    for depth, k in enumerate(fanouts.levels):
        side //= k
        digit = F.explode(F.sequence(F.lit(0), F.lit(k * k - 1)))
        made = levels[depth].where("lo <> hi").select("r", "c", digit.alias("d")).select((F.col("r") * k + _div(F.col("d").cast("long"), k)).alias("r"), (F.col("c") * k + F.pmod("d", F.lit(k))).alias("c"))
        path = fanouts.path(F.col("r") * side, F.col("c") * side, depth + 1)
        node = made.join(levels[depth + 1], ["r", "c"], "left").select(F.lit(depth + 1).alias("level"), path.alias("path"), "r", "c", F.lit(side).cast("long").alias("side"), F.coalesce("lo", F.lit(0)).alias("vmin"), F.coalesce("hi", F.lit(0)).alias("vmax"))
        out = out.unionByName(node)
    return out.select("level", "path", (F.col("r") * F.col("side")).alias("row0"), (F.col("c") * F.col("side")).alias("col0"), "side", "vmin", "vmax", (F.col("vmin") != F.col("vmax")).alias("mixed"))


def numbered(nodes: DataFrame) -> DataFrame:
    """A column `pos` from 0 in order of (level, path), by counts of pieces and then places inside them."""
    pieces = nodes.withColumn("piece", F.floor(F.col("path") / PIECE))
    counts = pieces.groupBy("level", "piece").agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("level", "piece").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))  # a row for each piece
    place = F.row_number().over(Window.partitionBy("level", "piece").orderBy("path")) - 1
    return pieces.withColumn("place", place).join(counts.select("level", "piece", before.alias("base")), ["level", "piece"]).withColumn("pos", (F.col("base") + F.col("place")).cast("long")).drop("piece", "place", "base")


def ranked(values: DataFrame) -> DataFrame:
    """value, rank (from 0) of distinct longs in `value`, by counts of pieces and then places inside them, as numbered()."""
    pieces = values.where("value is not null").withColumn("piece", F.call_function("div", F.col("value"), F.lit(PIECE).cast("long")) - F.when(F.col("value") < 0, 1).otherwise(0))
    counts = pieces.groupBy("piece").agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))  # a row for each piece
    place = F.row_number().over(Window.partitionBy("piece").orderBy("value")) - 1
    return pieces.withColumn("place", place).join(counts.select("piece", before.alias("base")), "piece").select("value", (F.col("base") + F.col("place")).cast("long").alias("rank"))


def with_parent(nodes: DataFrame, fanouts: Fanouts) -> DataFrame:
    k2 = reduce(lambda acc, x: F.when(F.col("level") == x[0] + 1, F.lit(x[1] * x[1]).cast("long")).otherwise(acc), enumerate(fanouts.levels), F.lit(1).cast("long"))
    child = nodes.where("level > 0").withColumn("up", F.call_function("div", F.col("path"), k2))
    parent = nodes.select((F.col("level") + 1).alias("level"), F.col("path").alias("up"), F.col("vmin").alias("pmin"), F.col("vmax").alias("pmax"))
    return child.join(parent, ["level", "up"])


def shape_stream(nodes: DataFrame, fanouts: Fanouts) -> DataFrame:
    """pos, v: the mixed bit of every node below the root and above the last level."""
    inner = nodes.where((F.col("level") > 0) & (F.col("level") < len(fanouts.levels)))
    return numbered(inner).select("pos", F.col("mixed").cast("long").alias("v"))


def maxgap_stream(nodes: DataFrame, fanouts: Fanouts) -> DataFrame:
    return numbered(with_parent(nodes, fanouts)).select("pos", (F.col("pmax") - F.col("vmax")).alias("v"))


def mingap_stream(nodes: DataFrame, fanouts: Fanouts, base: str = "parent") -> DataFrame:
    inner = with_parent(nodes, fanouts).where((F.col("level") < len(fanouts.levels)) & F.col("mixed"))
    gap = {"parent": F.col("vmin") - F.col("pmin"), "own": F.col("vmax") - F.col("vmin"), "own_minus_one": F.col("vmax") - F.col("vmin") - 1}[base]
    return numbered(inner).select("pos", gap.alias("v"))


def get_cells_rel(nodes: DataFrame, points: DataFrame, fanouts: Fanouts) -> DataFrame:
    """qid, row, col, value, levels: the deepest present node above each point; one equi-join with a row for each level."""
    row, col = F.col("row").cast("long"), F.col("col").cast("long")
    asked = points.select("qid", row.alias("row"), col.alias("col"), F.explode(F.array(*(F.struct(F.lit(d).alias("level"), fanouts.path(row, col, d).alias("path")) for d in range(len(fanouts.levels) + 1)))).alias("k")).select("qid", "row", "col", "k.level", "k.path")
    met = asked.join(nodes.select("level", "path", "vmax"), ["level", "path"])
    return met.groupBy("qid", "row", "col").agg(F.max_by("vmax", "level").alias("value"), F.max("level").cast("long").alias("levels"))


def search_window_rel(nodes: DataFrame, windows: DataFrame, fanouts: Fanouts) -> DataFrame:
    """qid, r1, r2, c1, c2: regions in the range, by a fixed chain of joins, one a level; open nodes go on.

    The nodes, and what each level meets, are written once: a plan over all levels would hold the whole tree's plan at each join.
    """
    side = fanouts.side
    nodes = written(nodes.select("level", "path", "row0", "col0", "vmin", "vmax"), "nodes", "level")
    open_ = windows.select("qid", "r1", "r2", "c1", "c2", "vb", "ve", F.lit(0).cast("long").alias("path"))
    out = None
    for depth in range(len(fanouts.levels) + 1):
        level = nodes.where(F.col("level") == depth).select("path", "row0", "col0", "vmin", "vmax")
        s = side - 1
        inside = (F.col("vmin") >= F.col("vb")) & (F.col("vmax") <= F.col("ve"))
        met = open_.join(level, "path").where((F.col("row0") <= F.col("r2")) & (F.col("row0") + s >= F.col("r1")) & (F.col("col0") <= F.col("c2")) & (F.col("col0") + s >= F.col("c1")) & (F.col("vmin") <= F.col("ve")) & (F.col("vmax") >= F.col("vb")))
        met = written(met, "met")
        got = met.where(inside).select("qid", F.greatest("r1", "row0").alias("r1"), F.least("r2", F.col("row0") + s).alias("r2"), F.greatest("c1", "col0").alias("c1"), F.least("c2", F.col("col0") + s).alias("c2"))
        out = got if out is None else out.unionByName(got)
        if depth < len(fanouts.levels):
            k = fanouts.levels[depth]
            side //= k
            below = met.where(~inside).select("qid", "r1", "r2", "c1", "c2", "vb", "ve", "path", F.explode(F.sequence(F.lit(0), F.lit(k * k - 1))).alias("digit"))
            open_ = below.select("qid", "r1", "r2", "c1", "c2", "vb", "ve", (F.col("path") * (k * k) + F.col("digit")).alias("path"))
    return out
