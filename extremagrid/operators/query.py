"""Cell lookup, search by value range in windows, and regional answers, on tiles and the crown above them."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.schedule import _div
from ..shared import written
from .store import Store, tree_of

#: Queries of a tile that move in one row, at most; so a hot tile's queries make many rows, in several tasks.
PACK = 8192
#: Queries that a task sorts by tile at once.
SORTED = 1 << 17
#: Open bounds of values: all longs lie between them.
LOWEST, HIGHEST = -(1 << 63), (1 << 63) - 1
BOUNDS = ["r1", "r2", "c1", "c2", "vb", "ve"]


def _met(store: Store, queries: DataFrame, fields: list[str]) -> DataFrame:
    """Tiles with their queries (tile_row, tile_col, and longs `fields`) as bytes `qs`, up to PACK of them a row.

    Queries are packed before they move, so blobs stay where they lie if the packed queries are small enough to
    be broadcast, and meet them in a join that adaptive execution can split if one tile has most queries.
    """
    def flushed(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        rows = np.stack([np.concatenate([b.column(c).to_numpy() for b in held]) for c in ("tile_row", "tile_col", *fields)])
        rows = rows[:, np.lexsort((rows[1], rows[0]))]
        edges = np.flatnonzero((np.diff(rows[0]) != 0) | (np.diff(rows[1]) != 0)) + 1
        cuts = [0]
        for end in [*edges.tolist(), rows.shape[1]]:
            cuts += [*range(cuts[-1] + PACK, end, PACK), end]
        data = [np.ascontiguousarray(rows[2:, a:b]).tobytes() for a, b in zip(cuts, cuts[1:])]
        return pa.RecordBatch.from_arrays([pa.array(rows[0, cuts[:-1]]), pa.array(rows[1, cuts[:-1]]), pa.array(data, pa.binary())], ["tile_row", "tile_col", "qs"])

    def run(batches):
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= SORTED:
                yield flushed(held)
                held, n = [], 0
        if n:
            yield flushed(held)

    packed = queries.select("tile_row", "tile_col", *fields).mapInArrow(run, "tile_row long, tile_col long, qs binary")
    return store.tiles.join(packed, ["tile_row", "tile_col"])


def _walks(batches, fields: list[str]):
    """Each tile of the Arrow batches as a dict, and its queries as an array for each field."""
    for batch in batches:
        for tile in batch.to_pylist():
            values = np.frombuffer(tile.pop("qs"), np.int64).reshape(len(fields), -1)
            yield tile, dict(zip(fields, values))


def _boxes(q: dict, r0: int, c0: int, s: int) -> np.ndarray:
    """The queries' windows inside the tile whose first cell is (r0, c0)."""
    return np.stack([np.maximum(0, q["r1"] - r0), np.minimum(s - 1, q["r2"] - r0), np.maximum(0, q["c1"] - c0), np.minimum(s - 1, q["c2"] - c0)], 1)


def get_cells(store: Store, points: DataFrame, trace: bool = False) -> DataFrame:
    """qid, row, col, value of each point (null outside the extents); with trace, levels gone down in the tile.

    Points meet the index first: uniform tiles answer from it, and no blob is read for them. Other points move,
    packed, to their tiles by an equi-join. Equal points are answered each on its own.
    """
    spec, s = store.spec, store.spec.side
    row, col = F.col("row").cast("long"), F.col("col").cast("long")
    inside = (row >= 0) & (row < spec.rows) & (col >= 0) & (col < spec.cols)
    asked = points.select(F.col("qid").cast("long").alias("qid"), row.alias("row"), col.alias("col"), F.when(inside, _div(row, s)).alias("tile_row"), F.when(inside, _div(col, s)).alias("tile_col"))
    flat = store.index.where("vmin_real = vmax_real").select("tile_row", "tile_col", F.col("vmax_real").alias("value"))
    known = asked.join(flat, ["tile_row", "tile_col"], "left")
    settled = F.col("tile_row").isNull() | F.col("value").isNotNull()
    level = F.when(F.col("value").isNotNull(), F.lit(0).cast("long"))
    fields = ["qid", "row", "col"]

    def run(batches):
        for tile, q in _walks(batches, fields):
            value, depth = tree_of(tile, spec).cells(q["row"] % s, q["col"] % s, trace=True)
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (q["qid"], q["row"], q["col"], value, depth)], ["qid", "row", "col", "value", "levels"])

    walked = _met(store, known.where(~settled), fields).mapInArrow(run, "qid long, row long, col long, value long, levels long")
    out = walked.unionByName(known.where(settled).select("qid", "row", "col", "value", level.alias("levels")))
    return out if trace else out.drop("levels")


def get_cell(store: Store, row: int, col: int) -> int | None:
    """One cell; a literal filter on the tile's key prunes the scan to one tile."""
    spec, s = store.spec, store.spec.side
    if not (0 <= row < spec.rows and 0 <= col < spec.cols):
        return None
    tile = store.tiles.where((F.col("tile_row") == row // s) & (F.col("tile_col") == col // s)).first()
    return int(tree_of(tile.asDict(), spec).cells(np.array([row % s]), np.array([col % s]))[0])


def _clipped_windows(store: Store, windows: DataFrame) -> DataFrame:
    """qid and bounds, clipped to the extents, without empty ones. Bounds of values that are absent or null are open."""
    spec = store.spec
    bound = lambda name, open_: (F.coalesce(F.col(name).cast("long"), F.lit(open_)) if name in windows.columns else F.lit(open_).cast("long")).alias(name)
    w = windows.select(F.col("qid").cast("long").alias("qid"), *(F.col(c).cast("long").alias(c) for c in ("r1", "r2", "c1", "c2")), bound("vb", LOWEST), bound("ve", HIGHEST))
    return w.select("qid", F.greatest("r1", F.lit(0)).alias("r1"), F.least("r2", F.lit(spec.rows - 1)).alias("r2"), F.greatest("c1", F.lit(0)).alias("c1"), F.least("c2", F.lit(spec.cols - 1)).alias("c2"), "vb", "ve").where("r1 <= r2 and c1 <= c2 and vb <= ve")


def _blocks(w: DataFrame, row1: Column, row2: Column, col1: Column, col2: Column) -> DataFrame:
    """`w` with br, bc: a row for each block between these block coordinates (equi keys, no nested loop)."""
    return w.withColumn("br", F.explode(F.sequence(row1, row2))).withColumn("bc", F.explode(F.sequence(col1, col2)))


def _sides(store: Store) -> list[int]:
    """Sides of the blocks of each level of the crown, from the root's to the tiles'."""
    out = [store.spec.whole.side]
    for k in store.spec.crown.levels:
        out.append(out[-1] // k)
    return out


def _quotient(a: Column, b: Column) -> Column:
    return F.call_function("div", a, b)


def descend(store: Store, windows: DataFrame, trace: bool = False, inside: bool = False) -> DataFrame:
    """Blocks of the crown and tiles at which a search ends, with its decision from extremes of real cells alone.

    Returns qid, bounds, level, br, bc (block's place in its level), vmin_real, vmax_real, decision: accept (all values
    are in the range) or open (a tile that must be walked); with trace, also drop (no value is) and open blocks above
    tiles. With `inside`, a block is accepted if all its real cells lie in the window, or have one value. A window starts on the lowest level whose blocks are as large as it is, so that it meets four of them at
    most; below, only children of open blocks are met. Every level is one equi-join with the same table of the crown.
    """
    spec, sides = store.spec, _sides(store)
    w = _clipped_windows(store, windows)
    size = F.greatest(F.col("r2") - F.col("r1"), F.col("c2") - F.col("c1")) + 1
    start = F.lit(0)
    for level, side in enumerate(sides):
        start = F.when(size <= side, F.lit(level)).otherwise(start)
    side = F.element_at(F.array(*(F.lit(s).cast("long") for s in sides)), F.col("level") + 1)
    at = w.withColumn("level", start).withColumn("side", side)
    state = _blocks(at, *(_quotient(F.col(c), F.col("side")) for c in ("r1", "r2", "c1", "c2")))
    none = F.lit(None).cast("long")
    state = state.select("qid", *BOUNDS, "level", "br", "bc", none.alias("vmin_real"), none.alias("vmax_real"), F.lit(None).cast("string").alias("decision"))
    nodes = store.crown.select(F.col("level").alias("on"), "path", F.col("vmin_real").alias("lo"), F.col("vmax_real").alias("hi"))
    whole = spec.whole
    for level, side in enumerate(sides):
        here = F.col("level") == level
        key = F.when(here, whole.path(F.col("br") * side, F.col("bc") * side, level))
        met = state.withColumn("key", key).join(nodes, (F.col("key") == F.col("path")) & (F.col("level") == F.col("on")), "left")
        said = F.when((F.col("hi") < F.col("vb")) | (F.col("lo") > F.col("ve")), "drop").when((F.col("lo") >= F.col("vb")) & (F.col("hi") <= F.col("ve")), "accept").otherwise("open")
        if inside:
            top, left = F.col("br") * side, F.col("bc") * side
            within = (F.col("r1") <= top) & (F.col("r2") >= F.least(top + (side - 1), F.lit(spec.rows - 1))) & (F.col("c1") <= left) & (F.col("c2") >= F.least(left + (side - 1), F.lit(spec.cols - 1)))
            said = F.when(within | (F.col("lo") == F.col("hi")), "accept").otherwise("open")
        judged = met.select("qid", *BOUNDS, "level", "br", "bc", *(F.when(here, F.col(new)).otherwise(F.col(old)).alias(old) for new, old in (("lo", "vmin_real"), ("hi", "vmax_real"))), F.when(here, said).otherwise(F.col("decision")).alias("decision"))
        state = judged if trace else judged.where("decision is null or decision <> 'drop'")
        if level + 1 == len(sides):
            break
        k, below = spec.crown.levels[level], sides[level + 1]
        opens = (F.col("level") == level) & (F.col("decision") == "open")
        span = lambda low, high, b: F.sequence(F.greatest(_div(F.col(low), below), F.col(b) * k), F.least(_div(F.col(high), below), F.col(b) * k + (k - 1)))  # noqa: B023, E731
        rows = F.when(opens, F.concat(span("r1", "r2", "br"), F.array(none)) if trace else span("r1", "r2", "br")).otherwise(F.array("br"))
        cut = state.withColumn("nr", F.explode(rows)).withColumn("nc", F.explode(F.when(opens & F.col("nr").isNotNull(), span("c1", "c2", "bc")).otherwise(F.array("bc"))))
        child = opens & F.col("nr").isNotNull()  # with trace, the open block itself stays as a row without a child's place
        state = cut.select("qid", *BOUNDS, F.when(child, F.lit(level + 1)).otherwise(F.col("level")).alias("level"), F.coalesce("nr", "br").alias("br"), F.col("nc").alias("bc"), "vmin_real", "vmax_real", F.when(~child, F.col("decision")).alias("decision"))
    return state


def _clipped(store: Store) -> list[Column]:
    """The window's part inside the block of descend()."""
    side = F.element_at(F.array(*(F.lit(s).cast("long") for s in _sides(store))), F.col("level") + 1)
    top, left = F.col("br") * side, F.col("bc") * side
    return [F.greatest("r1", top).alias("r1"), F.least("r2", top + side - 1).alias("r2"), F.greatest("c1", left).alias("c1"), F.least("c2", left + side - 1).alias("c2")]


def _tiles_of(store: Store, decided: DataFrame) -> DataFrame:
    """Rows of descend() as pairs of a window and a tile: blocks above tiles give all tiles that the window meets in them."""
    s, last = store.spec.side, len(store.spec.crown.levels)
    tiles = decided.where(F.col("level") == last).select("qid", *BOUNDS, F.col("br").alias("tile_row"), F.col("bc").alias("tile_col"))
    above = decided.where(F.col("level") < last)
    r1, r2, c1, c2 = _clipped(store)
    parts = above.select("qid", *BOUNDS, r1.alias("x1"), r2.alias("x2"), c1.alias("y1"), c2.alias("y2"))
    more = _blocks(parts, *(_div(F.col(c), s) for c in ("x1", "x2", "y1", "y2"))).select("qid", *BOUNDS, F.col("br").alias("tile_row"), F.col("bc").alias("tile_col"))
    return tiles.unionByName(more)


def decide(store: Store, windows: DataFrame) -> DataFrame:
    """Window and tile pairs with a decision from the index alone: drop, accept or open (without the crown)."""
    s = store.spec.side
    met = _blocks(_clipped_windows(store, windows), *(_div(F.col(c), s) for c in ("r1", "r2", "c1", "c2"))).withColumnsRenamed({"br": "tile_row", "bc": "tile_col"}).join(store.index, ["tile_row", "tile_col"])
    miss = (F.col("vmax_real") < F.col("vb")) | (F.col("vmin_real") > F.col("ve"))
    take = (F.col("vmin_real") >= F.col("vb")) & (F.col("vmax_real") <= F.col("ve"))
    return met.withColumn("decision", F.when(miss, "drop").when(take, "accept").otherwise("open"))


def _spread(regions: DataFrame, *more: str) -> DataFrame:
    """Cells of rectangles: qid, row, col and `more`."""
    return regions.withColumn("row", F.explode(F.sequence("r1", "r2"))).withColumn("col", F.explode(F.sequence("c1", "c2"))).select("qid", "row", "col", *more)


def search_window(store: Store, windows: DataFrame, emit: str = "regions") -> DataFrame:
    """Cells with values in [vb, ve] inside windows (qid, r1, r2, c1, c2[, vb, ve]); bounds inclusive, absent or null ones open.

    emit: regions (qid, r1, r2, c1, c2), positions (qid, row, col), cells (qid, row, col, value), count (qid, n;
    windows without a hit have 0) or visited (qid, visited: nodes that walks inside tiles look at). The search goes
    down the crown, then, in tiles that stay open, the tree. Reversed bounds give no rows. Equal qids stay
    apart only if their windows differ in nothing else either.
    """
    spec, s = store.spec, store.spec.side
    decided = written(descend(store, windows), "decided")  # used for accepted and for open blocks
    last = len(spec.crown.levels)
    accepted = decided.where("decision = 'accept'")
    opened = decided.where((F.col("decision") == "open") & (F.col("level") == last))
    fields = ["qid", *BOUNDS]
    if emit == "cells":
        uniform = F.col("vmin_real") == F.col("vmax_real")  # their value stands in the crown
        return _spread(accepted.where(uniform).select("qid", *_clipped(store), F.col("vmax_real").alias("value")), "value").unionByName(_walked_cells(store, _tiles_of(store, accepted.where(~uniform).unionByName(opened))))
    area = (F.col("r2") - F.col("r1") + 1) * (F.col("c2") - F.col("c1") + 1)

    def run(batches):
        for tile, q in _walks(batches, fields):
            r0, c0, seen = tile["tile_row"] * s, tile["tile_col"] * s, {}
            lane, box = tree_of(tile, spec).search_many(_boxes(q, r0, c0, s), q["vb"], q["ve"], seen if emit == "visited" else None)
            if emit == "visited":
                yield pa.RecordBatch.from_arrays([pa.array(q["qid"]), pa.array(seen["by_window"])], ["qid", "visited"])
            elif emit == "count":  # the tile's part of each window, so that no rectangles move
                n = np.zeros(len(q["qid"]), np.int64)
                np.add.at(n, lane, (box[:, 1] - box[:, 0] + 1) * (box[:, 3] - box[:, 2] + 1))
                yield pa.RecordBatch.from_arrays([pa.array(q["qid"][n > 0]), pa.array(n[n > 0])], ["qid", "n"])
            else:
                box = box + np.array([r0, r0, c0, c0])
                yield pa.RecordBatch.from_arrays([pa.array(q["qid"][lane]), *(pa.array(box[:, k]) for k in range(4))], ["qid", "r1", "r2", "c1", "c2"])

    walks = _met(store, _tiles_of(store, opened), fields)
    if emit == "visited":
        return walks.mapInArrow(run, "qid long, visited long").groupBy("qid").agg(F.sum("visited").alias("visited"))
    regions = accepted.select("qid", *_clipped(store))
    if emit == "count":
        parts = regions.select("qid", area.alias("n")).unionByName(walks.mapInArrow(run, "qid long, n long"))
        counts = parts.groupBy("qid").agg(F.sum("n").alias("n"))
        return windows.select("qid").distinct().join(counts, "qid", "left").select("qid", F.coalesce("n", F.lit(0)).cast("long").alias("n"))
    regions = regions.unionByName(walks.mapInArrow(run, "qid long, r1 long, r2 long, c1 long, c2 long"))
    return regions if emit == "regions" else _spread(regions)


def _walked_cells(store: Store, pairs: DataFrame) -> DataFrame:
    """qid, row, col, value of the cells that walks find for pairs of a window and a tile."""
    spec, s, fields = store.spec, store.spec.side, ["qid", *BOUNDS]

    def run(batches):
        for tile, q in _walks(batches, fields):
            r0, c0 = tile["tile_row"] * s, tile["tile_col"] * s
            boxes, tree = _boxes(q, r0, c0, s), tree_of(tile, spec)
            cells = np.cumsum((boxes[:, 1] - boxes[:, 0] + 1) * (boxes[:, 3] - boxes[:, 2] + 1))
            for part in np.split(np.arange(len(boxes)), np.flatnonzero(np.diff(cells >> 20)) + 1):  # bounds what is held at once
                lane, row, col, value = tree.values_in(boxes[part], q["vb"][part], q["ve"][part])
                yield pa.RecordBatch.from_arrays([pa.array(q["qid"][part[lane]]), pa.array(row + r0), pa.array(col + c0), pa.array(value)], ["qid", "row", "col", "value"])

    return _met(store, pairs, fields).mapInArrow(run, "qid long, row long, col long, value long")


def _whole_raster(store: Store, **more: int) -> DataFrame:
    spec = store.spec
    bounds = {"r1": 0, "r2": spec.rows - 1, "c1": 0, "c2": spec.cols - 1} | more
    return store.tiles.sparkSession.range(1).select(F.col("id").alias("qid"), *(F.lit(v).cast("long").alias(n) for n, v in bounds.items()))


def search_range(store: Store, vb: int, ve: int, emit: str = "positions") -> DataFrame:
    """The whole raster's cells with values in [vb, ve]. Tiles are met by a predicate on the index alone, without keys."""
    spec, s = store.spec, store.spec.side
    if emit == "count":
        return search_window(store, _whole_raster(store, vb=vb, ve=ve), "count").drop("qid")
    hit = store.tiles.where((F.col("vmax_real") >= vb) & (F.col("vmin_real") <= ve))
    inside = (F.col("vmin_real") >= vb) & (F.col("vmax_real") <= ve)
    top, left = F.col("tile_row") * s, F.col("tile_col") * s
    whole = hit.where(inside).select(top.alias("r1"), F.least(top + s - 1, F.lit(spec.rows - 1)).alias("r2"), left.alias("c1"), F.least(left + s - 1, F.lit(spec.cols - 1)).alias("c2"))

    def run(batches):
        for batch in batches:
            for tile in batch.to_pylist():
                r0, c0 = tile["tile_row"] * s, tile["tile_col"] * s
                box = np.array([[0, min(s, spec.rows - r0) - 1, 0, min(s, spec.cols - c0) - 1]], np.int64)
                found = tree_of(tile, spec).search_many(box, np.array([vb]), np.array([ve]))[1] + np.array([r0, r0, c0, c0])
                yield pa.RecordBatch.from_arrays([pa.array(found[:, k]) for k in range(4)], ["r1", "r2", "c1", "c2"])

    regions = whole.unionByName(hit.where(~inside).mapInArrow(run, "r1 long, r2 long, c1 long, c2 long"))
    if emit == "regions":
        return regions
    found = _spread(regions.withColumn("qid", F.lit(0)))
    return found.drop("qid") if emit == "positions" else search_window(store, _whole_raster(store, vb=vb, ve=ve), emit).drop("qid")


def search_value(store: Store, value: int, emit: str = "positions") -> DataFrame:
    return search_range(store, value, value, emit)


def region_values(store: Store, windows: DataFrame) -> DataFrame:
    """qid, row, col, value of every cell in each window."""
    return search_window(store, windows.drop("vb", "ve"), "cells")


def region_extrema(store: Store, windows: DataFrame) -> DataFrame:
    """qid, vmin, vmax (null for an empty window). Blocks of the crown inside a window answer from it; border tiles are walked."""
    spec, s, fields = store.spec, store.spec.side, ["qid", *BOUNDS]
    decided = written(descend(store, windows.drop("vb", "ve"), inside=True), "decided")

    def run(batches):
        for tile, q in _walks(batches, fields):
            low, high = tree_of(tile, spec).extrema_many(_boxes(q, tile["tile_row"] * s, tile["tile_col"] * s, s))
            yield pa.RecordBatch.from_arrays([pa.array(q["qid"]), pa.array(low), pa.array(high)], ["qid", "vmin", "vmax"])

    border = _met(store, _tiles_of(store, decided.where("decision = 'open'")), fields).mapInArrow(run, "qid long, vmin long, vmax long")
    both = decided.where("decision = 'accept'").select("qid", F.col("vmin_real").alias("vmin"), F.col("vmax_real").alias("vmax")).unionByName(border)
    found = both.groupBy("qid").agg(F.min("vmin").alias("vmin"), F.max("vmax").alias("vmax"))
    return windows.select("qid").distinct().join(found, "qid", "left")


def region_exists(store: Store, windows: DataFrame) -> DataFrame:
    """qid, found. A tile inside the window whose real extreme lies in the range is a proof; others are walked."""
    spec, s, fields = store.spec, store.spec.side, ["qid", *BOUNDS]
    decided = written(descend(store, windows), "decided")
    met = decided.where((F.col("level") == len(spec.crown.levels)) & (F.col("decision") == "open"))
    tr, tc = F.col("br") * s, F.col("bc") * s
    whole = (F.col("r1") <= tr) & (F.col("r2") >= F.least(tr + s - 1, F.lit(spec.rows - 1))) & (F.col("c1") <= tc) & (F.col("c2") >= F.least(tc + s - 1, F.lit(spec.cols - 1)))
    hit = F.col("vmin_real").between(F.col("vb"), F.col("ve")) | F.col("vmax_real").between(F.col("vb"), F.col("ve"))
    proved = decided.where("decision = 'accept'").select("qid").unionByName(met.where(whole & hit).select("qid")).distinct()

    def run(batches):
        for tile, q in _walks(batches, fields):
            lane, _ = tree_of(tile, spec).search_many(_boxes(q, tile["tile_row"] * s, tile["tile_col"] * s, s), q["vb"], q["ve"], first=True)
            yield pa.RecordBatch.from_arrays([pa.array(q["qid"][np.unique(lane)])], ["qid"])

    walked = _met(store, _tiles_of(store, met.join(proved, "qid", "left_anti")), fields).mapInArrow(run, "qid long")
    yes = proved.unionByName(walked).distinct().withColumn("found", F.lit(True))
    return windows.select("qid").distinct().join(yes, "qid", "left").select("qid", F.coalesce("found", F.lit(False)).alias("found"))


def region_sum(store: Store, windows: DataFrame) -> DataFrame:
    """qid, total, n of all cells in each window; sums are made in the tiles, only they move. Uniform tiles answer from the index."""
    spec, s, fields = store.spec, store.spec.side, ["qid", *BOUNDS]
    met = _blocks(_clipped_windows(store, windows.drop("vb", "ve")), *(_div(F.col(c), s) for c in ("r1", "r2", "c1", "c2"))).withColumnsRenamed({"br": "tile_row", "bc": "tile_col"}).join(store.index, ["tile_row", "tile_col"])
    flat = F.col("vmin_real") == F.col("vmax_real")
    tr, tc = F.col("tile_row") * s, F.col("tile_col") * s
    area = (F.least("r2", tr + s - 1) - F.greatest("r1", tr) + 1) * (F.least("c2", tc + s - 1) - F.greatest("c1", tc) + 1)

    def run(batches):
        for tile, q in _walks(batches, fields):
            upto = np.zeros((s + 1, s + 1), np.int64)  # sums of all cells above and to the left
            upto[1:, 1:] = tree_of(tile, spec).decode().cumsum(0).cumsum(1)
            r1, r2, c1, c2 = _boxes(q, tile["tile_row"] * s, tile["tile_col"] * s, s).T
            total = upto[r2 + 1, c2 + 1] - upto[r1, c2 + 1] - upto[r2 + 1, c1] + upto[r1, c1]
            yield pa.RecordBatch.from_arrays([pa.array(q["qid"]), pa.array(total), pa.array((r2 - r1 + 1) * (c2 - c1 + 1))], ["qid", "total", "n"])

    known = met.where(flat).select("qid", (area * F.col("vmax_real")).alias("total"), area.alias("n"))
    parts = known.unionByName(_met(store, met.where(~flat), fields).mapInArrow(run, "qid long, total long, n long"))
    return parts.groupBy("qid").agg(F.sum("total").alias("total"), F.sum("n").alias("n"))


def region_hist(store: Store, windows: DataFrame) -> DataFrame:
    """qid, value, n: how often each value stands in each window; counted in the tiles, so that no cells move."""
    spec, s, fields = store.spec, store.spec.side, ["qid", *BOUNDS]
    pairs = _blocks(_clipped_windows(store, windows.drop("vb", "ve")), *(_div(F.col(c), s) for c in ("r1", "r2", "c1", "c2"))).withColumnsRenamed({"br": "tile_row", "bc": "tile_col"})

    def run(batches):
        for tile, q in _walks(batches, fields):
            full = tree_of(tile, spec).decode()
            for qid, (r1, r2, c1, c2) in zip(q["qid"].tolist(), _boxes(q, tile["tile_row"] * s, tile["tile_col"] * s, s).tolist()):
                values, counts = np.unique(full[r1 : r2 + 1, c1 : c2 + 1], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(values), qid)), pa.array(values), pa.array(counts)], ["qid", "value", "n"])

    return _met(store, pairs, fields).mapInArrow(run, "qid long, value long, n long").groupBy("qid", "value").agg(F.sum("n").alias("n"))


def line(store: Store, row: int | None = None, col: int | None = None) -> DataFrame:
    """A row or a column: row, col, value."""
    one = _whole_raster(store, **({"r1": row, "r2": row} if row is not None else {"c1": col, "c2": col}))
    return region_values(store, one).drop("qid")
