"""The registered raster queries and their SQL, which is brute force on the raw tables.

Lookups, searches, regions, round trips and baselines go through stored tiles. `field_*`, `profile_*`, `nodes_*`,
`shape_bits_*`, `*_gaps_*`, `level_*`, `*_rel` and some `sql_*` are relations without tiles, that others are checked against.
"""

from __future__ import annotations

from collections.abc import Callable
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .baselines import frames
from .functions.bits import RankedBits
from .functions.splitcodes import SplitCodes, slc_cost, slc_widths
from .operators import query as q
from .operators import store as st
from .operators import values, volume, whole
from .operators.tree import Codec
from .plans import measures, relational, workloads
from .shared import fresh_path
from .sources.fields import FIELDS, Raster, duckdb_ctes, raster
from .streaming import events as ev

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
POINTS, WINDOWS, CAP, TILE = 500, 40, 60, 64


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def stored(spark: SparkSession, sf_dir: str, name: str, kind: str = "k2", tile: int | None = TILE, codec: Codec | None = None, pad: str = "zero") -> tuple[Raster, st.Store]:
    """The raster, and its tiles and crown, written and read back; with no tile's side, it is one tree at every scale."""
    r = raster(spark, sf_dir, name)
    return r, st.saved(st.encode_tiles(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(kind), tile or r.fanouts(kind).side, codec, pad)))


# fields, profiles and round trips -------------------------------------------------------------------
DEFINED = ("ship_ledger_0", "ship_count", "event_count", "event_peak_0", "event_ledger", "price_grid_1", "order_noise", "order_day", "vector_grid_2", "label_mask_quality", "trade_flow", "turn_length", "page_weight", "doc_size")
for _name in DEFINED:
    add(f"field_{_name}", lambda s, d, n=_name: raster(s, d, n).cells, f"WITH {duckdb_ctes(_name)} SELECT row::BIGINT AS row, col::BIGINT AS col, value::BIGINT AS value FROM cells")


def _profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in ("ship_ledger_0", "ship_count", "event_count", "price_grid_1", "vector_grid_2"):
        row = measures.raster_profile(raster(spark, sf_dir, name))
        out = row if out is None else out.unionByName(row)
    return out


add("profile_rasters", _profiles, " UNION ALL ".join(f"(WITH {duckdb_ctes(n)} SELECT '{n}' AS name, any_value(rows) AS n_rows, any_value(cols) AS n_cols, (SELECT count(DISTINCT value) FROM dense) AS n_values FROM dims)" for n in ("ship_ledger_0", "ship_count", "event_count", "price_grid_1", "vector_grid_2")))

ROUNDTRIPS = {
    "ledger_0": ("ship_ledger_0", "k2", None, "zero"), "ledger_3": ("ship_ledger_3", "k2", None, "zero"), "event_count": ("event_count", "k2", None, "zero"),
    "price": ("price_grid_1", "k2", None, "zero"), "noise": ("order_noise", "k2", None, "zero"), "vector": ("vector_grid_3", "k2", None, "zero"), "mask": ("label_mask_quality", "k2", None, "zero"),
    "two_stage": ("ship_ledger_1", "two_stage", None, "zero"), "k3": ("price_grid_1", "k3", None, "zero"), "k4": ("event_ledger", "k4", None, "zero"),
    "min_own": ("price_grid_0", "k2", Codec(min_base="own"), "zero"), "min_own_minus_one": ("ship_ledger_m1", "k2", Codec(min_base="own_minus_one"), "zero"),
    "dense_directory": ("event_peak_2", "k2", Codec(directory="dense"), "zero"), "free_levels": ("ship_ledger_2", "k2", Codec(max_levels=None), "zero"),
    "level_codes": ("ship_ledger_0", "two_stage", Codec(code_scope="level"), "zero"),
    "packed": ("order_day", "k2", Codec(packed=True), "zero"), "edge_pad": ("turn_length", "k2", None, "edge"),
}
for _key, (_field, _kind, _codec, _pad) in ROUNDTRIPS.items():
    add(f"roundtrip_{_key}", lambda s, d, a=(_field, _kind, TILE, _codec, _pad): st.decode(stored(s, d, *a)[1]), f"WITH {duckdb_ctes(_field)} SELECT row, col, value FROM dense")


def _global_widths(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = raster(spark, sf_dir, "event_ledger")
    return st.decode(st.encode_tiles(r.cells, st.with_global_widths(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), TILE))))


add("roundtrip_global_widths", _global_widths, f"WITH {duckdb_ctes('event_ledger')} SELECT row, col, value FROM dense")


# lookups -----------------------------------------------------------------------------------------------
def _lookup(field: str, kind: str = "k2") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, store = stored(spark, sf_dir, field, kind)
        return q.get_cells(store, workloads.points(spark, r, POINTS))

    return run


def _lookup_sql(field: str) -> str:
    return f"WITH {duckdb_ctes(field)}, {workloads.points_sql(POINTS)} SELECT qid, p.row, p.col, value FROM points p JOIN dense d ON p.row = d.row AND p.col = d.col"


for _key, _field, _kind in (("ledger", "ship_ledger_0", "k2"), ("two_stage", "ship_ledger_0", "two_stage"), ("event", "event_count", "k2"), ("noise", "order_noise", "k2")):
    add(f"cell_lookup_{_key}", _lookup(_field, _kind), _lookup_sql(_field))
add("cell_lookup_rel", lambda s, d: (lambda r: relational.get_cells_rel(relational.pyramid(r.cells, r.fanouts()), workloads.points(s, r, POINTS), r.fanouts()).drop("levels"))(raster(s, d, "price_grid_1")), _lookup_sql("price_grid_1"))


def _single_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells asked for one at a time."""
    store = stored(spark, sf_dir, "price_grid_1")[1]
    return spark.createDataFrame([(r, c, q.get_cell(store, r, c)) for r, c in ((0, 0), (17, 30), (44, 44))], "row long, col long, value long")


add("cell_single", _single_cells, f"WITH {duckdb_ctes('price_grid_1')} SELECT row, col, value FROM dense WHERE (row, col) IN ((0, 0), (17, 30), (44, 44))")


# windows ------------------------------------------------------------------------------------------------
def _window(field: str, emit: str, kind: str = "k2", cap: int | None = CAP) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, store = stored(spark, sf_dir, field, kind)
        return q.search_window(store, workloads.windows(spark, r, WINDOWS, cap), emit)

    return run


HIT = "d.row BETWEEN w.r1 AND w.r2 AND d.col BETWEEN w.c1 AND w.c2"
RANGE = f"{HIT} AND d.value BETWEEN w.vb AND w.ve"


def _window_sql(field: str, select: str, on: str = RANGE, cap: int | None = CAP, left: bool = False, tail: str = "") -> str:
    return f"WITH {duckdb_ctes(field)}, {workloads.windows_sql(WINDOWS, cap)} SELECT {select} FROM windows w {'LEFT ' if left else ''}JOIN dense d ON {on} {tail}"


for _key, _field, _kind in (("ledger", "ship_ledger_0", "k2"), ("event", "event_count", "k2"), ("vector", "vector_grid_2", "k2"), ("two_stage", "ship_ledger_1", "two_stage")):
    add(f"window_cells_{_key}", _window(_field, "cells", _kind), _window_sql(_field, "qid, d.row, d.col, d.value"))
add("window_positions", _window("ship_ledger_m1", "positions"), _window_sql("ship_ledger_m1", "qid, d.row, d.col"))
add("window_count", _window("ship_ledger_0", "count", cap=None), _window_sql("ship_ledger_0", "qid, count(d.value) AS n", cap=None, left=True, tail="GROUP BY qid"))
add("window_regions_area", lambda s, d: _window("event_ledger", "regions")(s, d).groupBy("qid").agg(F.sum((F.col("r2") - F.col("r1") + 1) * (F.col("c2") - F.col("c1") + 1)).alias("area")), _window_sql("event_ledger", "qid, count(*) AS area", tail="GROUP BY qid"))


def _window_rel(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = raster(spark, sf_dir, "price_grid_1")
    found = relational.search_window_rel(relational.pyramid(r.cells, r.fanouts()), workloads.windows(spark, r, WINDOWS, CAP), r.fanouts())
    inside = found.where((F.col("r1") < r.rows) & (F.col("c1") < r.cols))
    return inside.groupBy("qid").agg(F.sum((F.least("r2", F.lit(r.rows - 1)) - F.col("r1") + 1) * (F.least("c2", F.lit(r.cols - 1)) - F.col("c1") + 1)).alias("area"))


add("window_rel", _window_rel, _window_sql("price_grid_1", "qid, count(*) AS area", tail="GROUP BY qid"))
add("value_cells", lambda s, d: q.search_value(stored(s, d, "event_count")[1], 2), f"WITH {duckdb_ctes('event_count')} SELECT row, col FROM dense WHERE value = 2")
add("range_cells_all", lambda s, d: q.search_range(stored(s, d, "ship_ledger_m1")[1], 20, 60), f"WITH {duckdb_ctes('ship_ledger_m1')} SELECT row, col FROM dense WHERE value BETWEEN 20 AND 60")


def _pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    r, store = stored(spark, sf_dir, "ship_ledger_0")
    return q.decide(store, workloads.windows(spark, r, WINDOWS)).groupBy("qid", "decision").agg(F.count(F.lit(1)).alias("n"))


add("window_pruning_trace", _pruning, f"""WITH {duckdb_ctes("ship_ledger_0")}, {workloads.windows_sql(WINDOWS)},
tiles AS (SELECT row // {TILE} AS tr, col // {TILE} AS tc, min(value) AS lo, max(value) AS hi FROM dense GROUP BY ALL)
SELECT qid, CASE WHEN hi < vb OR lo > ve THEN 'drop' WHEN lo >= vb AND hi <= ve THEN 'accept' ELSE 'open' END AS decision, count(*) AS n
FROM windows w JOIN tiles t ON tr BETWEEN r1 // {TILE} AND r2 // {TILE} AND tc BETWEEN c1 // {TILE} AND c2 // {TILE} GROUP BY ALL""")


def _crown_sides(spec_levels: tuple[int, ...], side: int) -> list[int]:
    out = [side]
    for k in spec_levels:
        out.append(out[-1] // k)
    return out


LEDGER_SIDES = [4096, 2048, 1024, 512, 256, 128, 64]  # of the crown over the ledger's 2,500 rows, down to tiles


def _crown_pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks that searches visit on each level of the crown, by decision."""
    r, store = stored(spark, sf_dir, "ship_ledger_0")
    return q.descend(store, workloads.windows(spark, r, WINDOWS), trace=True).groupBy("qid", F.col("level").cast("long").alias("level"), "decision").agg(F.count(F.lit(1)).alias("n"))


def _crown_pruning_sql() -> str:
    size = "greatest(r2 - r1, c2 - c1) + 1"
    begins = "CASE " + " ".join(f"WHEN {size} <= {side} THEN {level}" for level, side in reversed(list(enumerate(LEDGER_SIDES)))) + " END"
    ctes = [duckdb_ctes("ship_ledger_0"), workloads.windows_sql(WINDOWS), f"w AS (SELECT *, {begins} AS begins FROM windows)"]
    said = "CASE WHEN hi < vb OR lo > ve THEN 'drop' WHEN lo >= vb AND hi <= ve THEN 'accept' ELSE 'open' END"
    for level, side in enumerate(LEDGER_SIDES):
        ctes.append(f"b{level} AS (SELECT row // {side} AS br, col // {side} AS bc, min(value) AS lo, max(value) AS hi FROM dense GROUP BY ALL)")
        meets = f"br BETWEEN r1 // {side} AND r2 // {side} AND bc BETWEEN c1 // {side} AND c2 // {side}"
        below = f" OR EXISTS (SELECT 1 FROM j{level - 1} p WHERE p.qid = w.qid AND p.decision = 'open' AND p.br = b.br // 2 AND p.bc = b.bc // 2)" if level else ""
        ctes.append(f"j{level} AS (SELECT w.*, {level}::BIGINT AS level, br, bc, {said} AS decision FROM w JOIN b{level} b ON {meets} WHERE begins = {level}{below})")
    return "WITH " + ", ".join(ctes) + " SELECT qid, level, decision, count(*) AS n FROM (" + " UNION ALL ".join(f"SELECT qid, level, decision FROM j{k}" for k in range(len(LEDGER_SIDES))) + ") GROUP BY ALL"


add("window_pruning_crown", _crown_pruning, _crown_pruning_sql())


# regions -------------------------------------------------------------------------------------------------
def _region(method, field: str = "ship_ledger_0") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, store = stored(spark, sf_dir, field)
        return method(store, workloads.windows(spark, r, WINDOWS, CAP))

    return run


add("region_values", _region(q.region_values), _window_sql("ship_ledger_0", "qid, d.row, d.col, d.value", HIT))
add("region_extrema", _region(q.region_extrema), _window_sql("ship_ledger_0", "qid, min(d.value) AS vmin, max(d.value) AS vmax", HIT, tail="GROUP BY qid"))
add("region_exists", _region(q.region_exists), _window_sql("ship_ledger_0", "qid, count(d.value) > 0 AS found", left=True, tail="GROUP BY qid"))
add("region_sum", _region(q.region_sum), _window_sql("ship_ledger_0", "qid, sum(d.value)::BIGINT AS total, count(*) AS n", HIT, tail="GROUP BY qid"))
add("region_hist", _region(q.region_hist, "event_count"), _window_sql("event_count", "qid, d.value, count(*) AS n", HIT, tail="GROUP BY ALL"))
add("row_slice", lambda s, d: q.line(stored(s, d, "ship_ledger_0")[1], row=1234), f"WITH {duckdb_ctes('ship_ledger_0')} SELECT row, col, value FROM dense WHERE row = 1234")
add("column_slice", lambda s, d: q.line(stored(s, d, "ship_ledger_0")[1], col=7), f"WITH {duckdb_ctes('ship_ledger_0')} SELECT row, col, value FROM dense WHERE col = 7")


# the tree as relations -------------------------------------------------------------------------------------
LEVELS = 6  # of the price grid at the scale of the SQL: 45 x 45 in a side of 64


def _nodes_sql(field: str, fan: tuple[int, ...] = (2,) * LEVELS) -> str:
    """CTEs of the present nodes of the tree over the padded square, level by level: nodes(level, path, row0, col0, side, vmin, vmax, mixed, pmin, pmax)."""
    side = prod(fan)
    sides = _crown_sides(fan, side)
    ctes = [duckdb_ctes(field), f"padded AS (SELECT g.id // {side} AS row, g.id % {side} AS col, coalesce(value, 0) AS value FROM (SELECT unnest(range({side * side})) AS id) g LEFT JOIN dense d ON d.row = g.id // {side} AND d.col = g.id % {side})"]
    for level, s in enumerate(sides):
        digits = " + ".join(f"(((a.row0 // {sides[j]}) % {fan[j - 1]}) * {fan[j - 1]} + (a.col0 // {sides[j]}) % {fan[j - 1]}) * {prod(fan[j:level]) ** 2}" for j in range(1, level + 1)) or "0"
        ctes.append(f"a{level} AS (SELECT row // {s} * {s} AS row0, col // {s} * {s} AS col0, min(value) AS vmin, max(value) AS vmax FROM padded GROUP BY ALL)")
        up = f"JOIN n{level - 1} p ON p.mixed AND p.row0 = a.row0 // {sides[level - 1]} * {sides[level - 1]} AND p.col0 = a.col0 // {sides[level - 1]} * {sides[level - 1]}" if level else ""
        pm = "p.vmin AS pmin, p.vmax AS pmax" if level else "0 AS pmin, 0 AS pmax"
        ctes.append(f"n{level} AS (SELECT {level} AS level, ({digits})::BIGINT AS path, a.row0::BIGINT AS row0, a.col0::BIGINT AS col0, {s}::BIGINT AS side, a.vmin, a.vmax, a.vmin <> a.vmax AS mixed, {pm} FROM a{level} a {up})")
    ctes.append("nodes AS (" + " UNION ALL ".join(f"SELECT * FROM n{level}" for level in range(len(sides))) + ")")
    return "WITH " + ", ".join(ctes)


def _nodes(spark: SparkSession, sf_dir: str, method=None, *more) -> DataFrame:
    r = raster(spark, sf_dir, "price_grid_1")
    nodes = relational.pyramid(r.cells, r.fanouts())
    return method(nodes, r.fanouts(), *more) if method else nodes


ORDERED = "row_number() OVER (ORDER BY level, path) - 1 AS pos"
NODE = "SELECT level, path, row0, col0, side, vmin, vmax, mixed FROM nodes"
add("nodes_price_grid", _nodes, f"{_nodes_sql('price_grid_1')} {NODE}")
add("nodes_event_count", lambda s, d: (lambda r: relational.pyramid(r.cells, r.fanouts()))(raster(s, d, "event_count")), f"{_nodes_sql('event_count', (2,) * 10)} {NODE}")
add("shape_bits_price", lambda s, d: _nodes(s, d, relational.shape_stream), f"{_nodes_sql('price_grid_1')} SELECT {ORDERED}, mixed::BIGINT AS v FROM nodes WHERE level BETWEEN 1 AND {LEVELS - 1}")
add("max_gaps_price", lambda s, d: _nodes(s, d, relational.maxgap_stream), f"{_nodes_sql('price_grid_1')} SELECT {ORDERED}, pmax - vmax AS v FROM nodes WHERE level > 0")
for _key, _base, _expr in (("", "parent", "vmin - pmin"), ("_own", "own", "vmax - vmin"), ("_own_minus_one", "own_minus_one", "vmax - vmin - 1")):
    add(f"min_gaps_price{_key}", lambda s, d, b=_base: _nodes(s, d, relational.mingap_stream, b), f"{_nodes_sql('price_grid_1')} SELECT {ORDERED}, {_expr} AS v FROM nodes WHERE mixed AND level BETWEEN 1 AND {LEVELS - 1}")


def _lookup_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Levels that a lookup goes down in one tree over the whole raster."""
    r, store = stored(spark, sf_dir, "price_grid_1", tile=None)
    return q.get_cells(store, workloads.points(spark, r, POINTS), trace=True).select("qid", "levels")


add("cell_lookup_levels", _lookup_levels, f"{_nodes_sql('price_grid_1')}, {workloads.points_sql(POINTS)} SELECT qid, max(level)::BIGINT AS levels FROM points p JOIN nodes n ON p.row // n.side * n.side = row0 AND p.col // n.side * n.side = col0 GROUP BY qid")


def _lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return st.stream_lengths(stored(spark, sf_dir, "price_grid_1", tile=1 << LEVELS)[1])


def _lengths_sql(field: str, fan: tuple[int, ...]) -> str:
    inner = f"level BETWEEN 1 AND {len(fan) - 1}"
    return f"{_nodes_sql(field, fan)} SELECT 0::BIGINT AS tile_path, count(*) FILTER ({inner}) AS shape_len, count(*) FILTER (level > 0) AS max_len, count(*) FILTER (mixed AND {inner}) AS min_len FROM nodes"


TWO_STAGE = (4, 4, 4)  # of the price grid at the scale of the SQL
add("stream_lengths", _lengths, _lengths_sql("price_grid_1", (2,) * LEVELS))
add("stream_lengths_two_stage", lambda s, d: st.stream_lengths(stored(s, d, "price_grid_1", "two_stage", 1 << LEVELS)[1]), _lengths_sql("price_grid_1", TWO_STAGE))


def _streams_sql(fan: tuple[int, ...]) -> str:
    inner = f"level BETWEEN 1 AND {len(fan) - 1}"
    parts = (("shape", "mixed::BIGINT", inner), ("maxgap", "pmax - vmax", "level > 0"), ("mingap", "vmin - pmin", f"mixed AND {inner}"))
    return f"{_nodes_sql('price_grid_1', fan)} " + " UNION ALL ".join(f"SELECT '{name}' AS component, {ORDERED}, {v} AS v FROM nodes WHERE {where}" for name, v, where in parts)


for _key, _kind, _fan in (("", "k2", (2,) * LEVELS), ("_two_stage", "two_stage", TWO_STAGE)):
    add(f"assembled_streams{_key}", lambda s, d, k=_kind: whole.assemble(stored(s, d, "price_grid_1", k, 16)[1]), _streams_sql(_fan))
add("level_profile", lambda s, d: (lambda r: measures.level_profile(relational.pyramid(r.cells, r.fanouts()), r.fanouts()))(raster(s, d, "price_grid_1")), f"{_nodes_sql('price_grid_1')} SELECT level::BIGINT AS level, count(*) AS n_nodes, count(*) FILTER (mixed) AS n_mixed, sum(pmax - vmax)::BIGINT AS max_gaps, coalesce(sum(vmin - pmin) FILTER (mixed AND level < {LEVELS}), 0)::BIGINT AS min_gaps FROM nodes WHERE level > 0 GROUP BY level")
add("level_gap_bits", lambda s, d: (lambda r: measures.gap_bits(relational.pyramid(r.cells, r.fanouts()), r.fanouts()))(raster(s, d, "price_grid_1")), f"{_nodes_sql('price_grid_1')} SELECT level::BIGINT AS level, length(bin(pmax - vmax))::BIGINT AS bits, count(*) AS n FROM nodes WHERE level > 0 GROUP BY ALL")


def _visited(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes that a search looks at in one tree over the whole raster."""
    r, store = stored(spark, sf_dir, "price_grid_1", tile=1 << LEVELS)
    return q.search_window(store, workloads.windows(spark, r, WINDOWS), "visited")


add("window_nodes_visited", _visited, f"""{_nodes_sql('price_grid_1')}, {workloads.windows_sql(WINDOWS)}, ends AS (SELECT min(value) AS lo, max(value) AS hi FROM dense)
SELECT qid, count(*) AS visited FROM windows w JOIN ends ON NOT (hi < vb OR lo > ve) AND NOT (lo >= vb AND hi <= ve) JOIN nodes n ON level > 0
AND row0 <= r2 AND row0 + side > r1 AND col0 <= c2 AND col0 + side > c1 AND pmin <= ve AND pmax >= vb AND NOT (pmin >= vb AND pmax <= ve) GROUP BY qid""")


def _rank_positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranks of the stored shape bits, through the blob's directory."""
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            for blob in batch.column("shape").to_pylist():
                bits = RankedBits.from_bytes(blob)
                at = list(range(bits.n))
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(bits.rank1(at), pa.int64())], ["pos", "rank"])

    return stored(spark, sf_dir, "price_grid_1", tile=1 << LEVELS)[1].tiles.select("shape").mapInArrow(run, "pos long, rank long")


add("rank_positions", _rank_positions, f"{_nodes_sql('price_grid_1')}, s AS (SELECT {ORDERED}, mixed::BIGINT AS v FROM nodes WHERE level BETWEEN 1 AND {LEVELS - 1}) SELECT pos, sum(v) OVER (ORDER BY pos)::BIGINT AS rank FROM s")


def _select_positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Places of the ones in the stored shape bits, by their number."""
    import pyarrow as pa

    def run(batches):
        for batch in batches:
            for blob in batch.column("shape").to_pylist():
                bits = RankedBits.from_bytes(blob)
                number = list(range(1, bits.ones + 1))
                yield pa.RecordBatch.from_arrays([pa.array(number, pa.int64()), pa.array(bits.select1(number), pa.int64())], ["number", "pos"])

    return stored(spark, sf_dir, "price_grid_1", tile=1 << LEVELS)[1].tiles.select("shape").mapInArrow(run, "number long, pos long")


add("select_positions", _select_positions, f"{_nodes_sql('price_grid_1')}, s AS (SELECT {ORDERED}, mixed FROM nodes WHERE level BETWEEN 1 AND {LEVELS - 1}) SELECT row_number() OVER (ORDER BY pos) AS number, pos FROM s WHERE mixed")


def _tile_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored(spark, sf_dir, "ship_ledger_0")[1].index.select("tile_row", "tile_col", "vmin_real", "vmax_real", "n_cells")


add("tile_index", _tile_index, f"WITH {duckdb_ctes('ship_ledger_0')} SELECT row // {TILE} AS tile_row, col // {TILE} AS tile_col, min(value) AS vmin_real, max(value) AS vmax_real, count(*) AS n_cells FROM dense GROUP BY ALL")
def _crown_nodes_sql() -> str:
    rows = []
    for level, s in enumerate(LEDGER_SIDES):
        digits = " + ".join(f"(((row // {LEDGER_SIDES[j]}) % 2) * 2 + (col // {LEDGER_SIDES[j]}) % 2) * {4 ** (level - j)}" for j in range(1, level + 1)) or "0"
        beyond = f"(min(row) // {s} * {s} + {s} > (SELECT rows FROM dims) OR min(col) // {s} * {s} + {s} > (SELECT cols FROM dims))"
        rows.append(f"SELECT {level}::BIGINT AS level, any_value({digits})::BIGINT AS path, CASE WHEN {beyond} THEN least(min(value), 0) ELSE min(value) END AS vmin, CASE WHEN {beyond} THEN greatest(max(value), 0) ELSE max(value) END AS vmax, min(value) AS vmin_real, max(value) AS vmax_real, count(*) AS n_cells FROM dense GROUP BY row // {s}, col // {s}")
    return f"WITH {duckdb_ctes('ship_ledger_0')} " + " UNION ALL ".join(rows)


add("crown_nodes", lambda s, d: stored(s, d, "ship_ledger_0")[1].crown.withColumn("level", F.col("level").cast("long")), _crown_nodes_sql())


# codes ------------------------------------------------------------------------------------------------------
def _slc_access(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's size, read back by random access from split-level codes of blocks of documents."""
    import pyarrow as pa

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("doc_id")
        codes = SplitCodes.from_bytes(SplitCodes(table.column("n_chars").to_numpy()).to_bytes())
        at = [k * 7919 % codes.n for k in range(codes.n)]
        return pa.table({"doc_id": table.column("doc_id").take(pa.array(at)), "v": pa.array(codes.get(at))})

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "n_chars", F.expr("doc_id div 1021").alias("part"))
    return docs.groupBy("part").applyInArrow(run, "doc_id long, v long").distinct()


add("slc_access", _slc_access, "SELECT doc_id, n_chars AS v FROM documents")
add("slc_histogram", lambda s, d: s.read.parquet(f"{d}/documents.parquet").groupBy(F.length(F.bin("n_chars")).cast("long").alias("bits")).agg(F.count(F.lit(1)).alias("n")), "SELECT length(bin(n_chars))::BIGINT AS bits, count(*) AS n FROM documents GROUP BY ALL")


SIZED = {"n_chars": ("documents", "n_chars"), "quantity": ("lineitem", "l_quantity"), "customer": ("orders", "o_custkey")}


def _slc_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits, in hundredths, of columns in split-level codes of the best widths, for at most one to three levels."""
    rows = []
    for name, (table, column) in SIZED.items():
        values = spark.read.parquet(f"{sf_dir}/{table}.parquet").select(F.col(column).cast("long").alias("v"))
        counts = values.groupBy(F.length(F.bin("v")).alias("bits")).agg(F.count(F.lit(1)).alias("n")).collect()  # 64 rows at most
        hist = {r["bits"]: r["n"] for r in counts}
        rows += [(name, most, round(100 * slc_cost(hist, slc_widths(hist, most)))) for most in (1, 2, 3)]
    return spark.createDataFrame(rows, "name string, most_levels long, hundredths long")


def _slc_sizes_sql(name: str) -> str:
    """Every cut of the bit lengths into up to three levels is tried; equal cuts stand for fewer levels."""
    table, column = SIZED[name]
    return f"""(WITH h AS (SELECT length(bin({column}::BIGINT)) AS b, count(*) AS c FROM {table} GROUP BY ALL), t AS (SELECT max(b) AS top, sum(c) AS total FROM h),
g AS (SELECT p, (SELECT coalesce(sum(c), 0) FROM h WHERE b > p) AS beyond FROM t, unnest(range(1, top)) u(p)),
costs AS (SELECT 1 AS levels, 100 * top * total AS cost FROM t
UNION ALL SELECT 2, (100 * x.p + 105) * total + 100 * (top - x.p) * x.beyond FROM t, g x
UNION ALL SELECT 3, (100 * x.p + 105) * total + (100 * (y.p - x.p) + 105) * x.beyond + 100 * (top - y.p) * y.beyond FROM t, g x JOIN g y ON y.p > x.p)
SELECT '{name}' AS name, m AS most_levels, min(cost)::BIGINT AS hundredths FROM unnest([1::BIGINT, 2, 3]) w(m) JOIN costs ON levels <= m GROUP BY m)"""


add("slc_sizes", _slc_sizes, " UNION ALL ".join(map(_slc_sizes_sql, SIZED)))


# baselines ------------------------------------------------------------------------------------------------------
def _base_cells(kind: str, field: str, n: int = POINTS) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = raster(spark, sf_dir, field)
        return frames.baseline_cells(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), TILE), kind, workloads.points(spark, r, n))

    return run


def _base_windows(kind: str, field: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = raster(spark, sf_dir, field)
        return frames.baseline_windows(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), TILE), kind, workloads.windows(spark, r, WINDOWS, CAP))

    return run


MASK, MASK_LEVELS = "label_mask_quality", 5  # 32 x 32 at the scale of the SQL
for _kind, _field in (("binary", MASK), ("two_colour", MASK), ("forest", "event_count"), ("cube", "event_count"), ("plain", "price_grid_1"), ("deflate", "price_grid_1"), ("zone", "ship_count")):
    add(f"{_kind}_cells", _base_cells(_kind, _field), _lookup_sql(_field))
for _kind, _field in (("two_colour", MASK), ("forest", "event_ledger"), ("cube", "event_count"), ("zone", "ship_count"), ("plain", "price_grid_1"), ("deflate", "price_grid_1")):
    add(f"{_kind}_windows", _base_windows(_kind, _field), _window_sql(_field, "qid, d.row, d.col"))


def _mask(spark: SparkSession, sf_dir: str, tile: int = TILE) -> tuple[Raster, st.Spec]:
    r = raster(spark, sf_dir, MASK)
    return r, st.spec_of(r.rows, r.cols, r.fanouts(), tile)


def _neighbours(incoming: bool) -> Query:
    """The mask as a graph's adjacency matrix: who follows whom."""
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, spec = _mask(spark, sf_dir)
        return frames.neighbours(r.cells, spec, spark.range(r.rows).select(F.col("id").alias("node")), incoming)

    return run


ONES = f"WITH {duckdb_ctes(MASK)} SELECT {{}} FROM dense WHERE value = 1"
add("binary_rows", lambda s, d: _neighbours(False)(s, d).toDF("row", "col"), ONES.format("row, col"))
add("binary_columns", lambda s, d: _neighbours(True)(s, d).toDF("col", "row"), ONES.format("row, col"))
add("graph_outgoing", _neighbours(False), ONES.format("row AS node, col AS neighbour"))
add("graph_incoming", _neighbours(True), ONES.format("col AS node, row AS neighbour"))


def _mask_bits(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r, spec = _mask(spark, sf_dir, 1 << MASK_LEVELS)
        return frames.baseline_bits(r.cells, spec, kind).select("kind", "bits", "status")

    return run


_blocks = " + ".join(f"count(DISTINCT (row // {1 << (MASK_LEVELS - k)}, col // {1 << (MASK_LEVELS - k)}))" for k in range(MASK_LEVELS))
add("binary_tree_bits", _mask_bits("binary"), f"WITH {duckdb_ctes(MASK)} SELECT 'binary' AS kind, (4 * ({_blocks}))::BIGINT AS bits, 'built' AS status FROM dense WHERE value = 1")
add("two_colour_bits", _mask_bits("two_colour"), f"{_nodes_sql(MASK, (2,) * MASK_LEVELS)} SELECT 'two_colour' AS kind, (count(*) FILTER (level > 0) + count(*) FILTER (level BETWEEN 1 AND {MASK_LEVELS - 1} AND NOT mixed))::BIGINT AS bits, 'built' AS status FROM nodes")


def _same_shape(spark: SparkSession, sf_dir: str) -> DataFrame:
    """On a 0/1 raster the extrema tree has the two-colour tree's shape, bit by bit."""
    import pyarrow as pa

    from .baselines.structures import TwoColourTree, from_bytes

    r, spec = _mask(spark, sf_dir, 1 << MASK_LEVELS)
    tiles = st.encode_tiles(r.cells, spec).tiles.select("tile_row", "tile_col", "shape")
    both = tiles.join(frames.build(r.cells, spec, "two_colour").tiles, ["tile_row", "tile_col"]).select("shape", "blob")

    def run(batches):
        for batch in batches:
            for shape, blob in zip(*(batch.column(c).to_pylist() for c in ("shape", "blob"))):
                a, b = RankedBits.from_bytes(shape), TwoColourTree.of(from_bytes(blob)).forest.shape
                at = list(range(max(a.n, b.n)))
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(a[at].astype(int), pa.int64()), pa.array(b[at].astype(int), pa.int64())], ["pos", "extrema", "two_colour"])

    return both.mapInArrow(run, "pos long, extrema long, two_colour long")


add("same_shape_two_colour", _same_shape, f"{_nodes_sql(MASK, (2,) * MASK_LEVELS)} SELECT {ORDERED}, mixed::BIGINT AS extrema, mixed::BIGINT AS two_colour FROM nodes WHERE level BETWEEN 1 AND {MASK_LEVELS - 1}")


def _forest_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Built size beside the formula's, over one tile that holds the whole raster."""
    r = raster(spark, sf_dir, "trade_flow")
    built = frames.baseline_bits(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), r.fanouts().side), "forest").select(F.col("bits").alias("built"))
    said = frames.threshold_forest_bits(relational.pyramid(r.cells, r.fanouts()), len(r.fanouts().levels)).select(F.col("bits").alias("formula"))
    return built.crossJoin(said)  # one row each


def _cube_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    r, store = stored(spark, sf_dir, "price_grid_0", tile=64)
    return frames.value_cube_bits(st.decode(store), r.rows, r.cols)


add("threshold_bits", _forest_bits, f"""{_nodes_sql("trade_flow", (2,) * 5)}, v AS (SELECT value, dense_rank() OVER (ORDER BY value) AS k FROM (SELECT DISTINCT value FROM padded)),
s AS (SELECT level, b.k - a.k AS n FROM nodes JOIN v a ON a.value = vmin JOIN v b ON b.value = vmax WHERE mixed AND level < 5),
t AS (SELECT (sum(4 * n) + sum(4 * n) FILTER (level < 4) - coalesce(sum(n) FILTER (level > 0), 0))::BIGINT AS bits FROM s) SELECT bits AS built, bits AS formula FROM t""")


# sizes: bits follow from counts, widths of least cost and directories ----------------------------------------------
def _directory_sql(n: str, kind: str = "sparse") -> str:
    words = f"((greatest(1, {n}) + 255) // 256 * 8)"
    return {"sparse": f"32 * (({words} + 19) // 20)", "dense": f"96 * ({words} // 8)", "none": "0"}[kind]


def _code_bits_sql(name: str, values: str) -> str:
    """CTEs that end in {name}(bits): a stream's split-level codes with up to three levels and 5 % directories."""
    mark = lambda n: f"({n} + {_directory_sql(n)})"
    return f"""{name}_h AS (SELECT length(bin(v)) AS b, count(*) AS c FROM ({values}) x GROUP BY ALL), {name}_t AS (SELECT max(b) AS top, sum(c)::BIGINT AS total FROM {name}_h),
{name}_g AS (SELECT p, (SELECT coalesce(sum(c), 0)::BIGINT FROM {name}_h WHERE b > p) AS beyond FROM {name}_t, unnest(range(1, top)) u(p)),
{name} AS (SELECT bits::BIGINT AS bits FROM (SELECT 1 AS levels, 0 AS p1, 0 AS p2, 100 * top * total AS cost, top * total AS bits FROM {name}_t
UNION ALL SELECT 2, x.p, 0, (100 * x.p + 105) * total + 100 * (top - x.p) * x.beyond, x.p * total + {mark('total')} + (top - x.p) * x.beyond FROM {name}_t, {name}_g x
UNION ALL SELECT 3, x.p, y.p, (100 * x.p + 105) * total + (100 * (y.p - x.p) + 105) * x.beyond + 100 * (top - y.p) * y.beyond, x.p * total + {mark('total')} + (y.p - x.p) * x.beyond + {mark('x.beyond')} + (top - y.p) * y.beyond FROM {name}_t, {name}_g x JOIN {name}_g y ON y.p > x.p) ORDER BY cost, levels, p2, p1 LIMIT 1)"""


_inner = f"level BETWEEN 1 AND {LEVELS - 1}"
_shape_n = f"(SELECT count(*) FROM nodes WHERE {_inner})"
add("space_by_component", lambda s, d: st.space_report(stored(s, d, "price_grid_1", tile=1 << LEVELS)[1]).where("component <> 'headers'"), f"""{_nodes_sql("price_grid_1")}, {_code_bits_sql("mx", "SELECT pmax - vmax AS v FROM nodes WHERE level > 0")}, {_code_bits_sql("mn", f"SELECT vmin - pmin AS v FROM nodes WHERE mixed AND {_inner}")}
SELECT 'shape' AS component, {_shape_n}::BIGINT AS bits UNION ALL SELECT 'directory', ({_directory_sql(_shape_n)})::BIGINT UNION ALL SELECT 'maxima', bits FROM mx UNION ALL SELECT 'minima', bits FROM mn
UNION ALL SELECT 'root', 128 UNION ALL SELECT 'offsets', {64 * 2 * LEVELS} UNION ALL SELECT 'plain32', 32 * count(*) FROM dense""")


def _directories(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of the shape's rank directory of each kind, in one tree over the whole raster."""
    parts = [st.space_report(stored(spark, sf_dir, "price_grid_1", tile=None, codec=Codec(directory=kind))[1]).where("component = 'directory'").select(F.lit(kind).alias("directory"), "bits") for kind in ("none", "sparse", "dense")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


add("directory_tradeoff", _directories, f"{_nodes_sql('price_grid_1')} " + " UNION ALL ".join(f"SELECT '{kind}' AS directory, ({_directory_sql(_shape_n, kind)})::BIGINT AS bits" for kind in ("none", "sparse", "dense")))


BASES = (("parent", "vmin - pmin"), ("own", "vmax - vmin"), ("own_minus_one", "vmax - vmin - 1"))


def _min_bases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of the minima for each number that their gaps are counted from, in one tree over the whole raster."""
    out = None
    for base, _ in BASES:
        part = st.space_report(stored(spark, sf_dir, "price_grid_1", tile=None, codec=Codec(min_base=base))[1]).where("component = 'minima'").select(F.lit(base).alias("min_base"), "bits")
        out = part if out is None else out.unionByName(part)
    return out


add("min_base_tradeoff", _min_bases, f"{_nodes_sql('price_grid_1')}, " + ", ".join(_code_bits_sql(base, f"SELECT {gap} AS v FROM nodes WHERE mixed AND {_inner}") for base, gap in BASES) + " " + " UNION ALL ".join(f"SELECT '{base}' AS min_base, bits FROM {base}" for base, _ in BASES))
add("space_ratio_sweep", lambda s, d: measures.sweep(s, d))
add("space_vs_baselines", lambda s, d: measures.against_baselines(raster(s, d, "event_count")))


def _cube_bits_sql() -> str:
    """One number, from dense: 8 bits for each non-empty block of the cube of rows, columns and ranks, above its cells."""
    return f"(WITH k AS (SELECT row, col, dense_rank() OVER (ORDER BY value) - 1 AS z FROM dense), side AS (SELECT pow(2, ceil(log2(greatest(max(row) + 1, max(col) + 1, max(z) + 1))))::BIGINT AS s FROM k) SELECT sum(n)::BIGINT FROM (SELECT l, count(DISTINCT (row // l, col // l, z // l)) * 8 AS n FROM k, (SELECT (1 << i)::BIGINT AS l FROM range(1, 20) t(i)) WHERE l <= (SELECT s FROM side) GROUP BY l))"


add("cube_bits", _cube_bits, f"WITH {duckdb_ctes('price_grid_0')} SELECT {_cube_bits_sql()} AS bits")


def _sizes_in_one_tile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of the tree and of the earlier structures, each as one tile over the whole raster."""
    r = raster(spark, sf_dir, "trade_flow")
    return measures.against_baselines(r, r.fanouts().side, ("forest", "cube", "plain", "zone")).select("kind", F.col("bits").cast("long").alias("bits"))


_FLOW = (2,) * 5
_flow_inner = "level BETWEEN 1 AND 4"
_flow_shape = f"(SELECT count(*) FROM nodes WHERE {_flow_inner})"
add("space_in_one_tile", _sizes_in_one_tile, f"""{_nodes_sql("trade_flow", _FLOW)}, {_code_bits_sql("mx", "SELECT pmax - vmax AS v FROM nodes WHERE level > 0")}, {_code_bits_sql("mn", f"SELECT vmin - pmin AS v FROM nodes WHERE mixed AND {_flow_inner}")},
v AS (SELECT value, dense_rank() OVER (ORDER BY value) AS k FROM (SELECT DISTINCT value FROM padded)), s AS (SELECT level, b.k - a.k AS n FROM nodes JOIN v a ON a.value = vmin JOIN v b ON b.value = vmax WHERE mixed AND level < 5)
SELECT 'extrema' AS kind, ({_flow_shape} + {_directory_sql(_flow_shape)} + mx.bits + mn.bits + 128)::BIGINT AS bits FROM mx, mn
UNION ALL SELECT 'forest', (sum(4 * n) + sum(4 * n) FILTER (level < 4) - coalesce(sum(n) FILTER (level > 0), 0))::BIGINT FROM s
UNION ALL SELECT 'cube', {_cube_bits_sql()} UNION ALL SELECT 'plain', 32 * count(*) FROM dense UNION ALL SELECT 'zone', 32 * count(*) + 128 FROM dense""")
add("exchange_bytes", lambda s, d: measures.exchange_bytes(*stored(s, d, "ship_ledger_0", tile=256)))
add("work_vs_baselines", lambda s, d: measures.head_to_head(s, raster(s, d, "event_count"), 2000, 200, CAP, TILE).drop("seconds").where("kind <> 'two_stage'"))


def _heights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Levels below the root, for each schedule of the fields' fan-outs."""
    rows = [(name, kind, len(raster(spark, sf_dir, name).fanouts(kind).levels)) for name in ("ship_ledger_0", "event_count", "price_grid_1") for kind in ("k2", "k4", "two_stage")]
    return spark.createDataFrame(rows, "name string, kind string, levels long")


def _heights_sql() -> str:
    rows = []
    for name in ("ship_ledger_0", "event_count", "price_grid_1"):
        for kind, reach in (("k2", "pow(2, l)"), ("k4", "pow(4, l)"), ("two_stage", "CASE WHEN l <= 4 THEN pow(4, l) ELSE 256 * pow(2, l - 4) END")):
            rows.append(f"(WITH {duckdb_ctes(name)} SELECT '{name}' AS name, '{kind}' AS kind, min(l)::BIGINT AS levels FROM dims, range(40) t(l) WHERE {reach} >= greatest(rows, cols))")
    return " UNION ALL ".join(rows)


add("heights", _heights, _heights_sql())


def _agree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points on which the tree, its two-stage form and every baseline give one answer."""
    r, store = stored(spark, sf_dir, "event_count")
    p = workloads.points(spark, r, 200)
    parts = [q.get_cells(store, p), q.get_cells(stored(spark, sf_dir, "event_count", "two_stage")[1], p)]
    parts += [frames.baseline_cells(r.cells, store.spec, kind, p) for kind in ("forest", "cube", "plain", "deflate", "zone")]
    union = parts[0]
    for part in parts[1:]:
        union = union.unionByName(part)
    return union.groupBy("qid").agg(F.count_distinct("value").alias("answers"), F.count(F.lit(1)).alias("methods"))


add("agree_all_methods", _agree, "SELECT i::BIGINT AS qid, 1::BIGINT AS answers, 7::BIGINT AS methods FROM range(200) t(i)")
add("precision_error", lambda s, d: measures.quantisation_error(s.read.parquet(f"{d}/part.parquet"), "p_retailprice", 0), "SELECT max(abs(p_retailprice - floor(p_retailprice))) < 1.0 AS within FROM part")


# around the methods -----------------------------------------------------------------------------------------------
def _source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The data source with pushed filters, over tiles in the shared folder."""
    from .sources.tilesource import ExtremaTiles

    r = raster(spark, sf_dir, "event_count")
    store = st.encode_tiles(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), TILE))
    path = fresh_path(spark, "source")
    st.write(store, path)
    path = f"{path}/tiles"
    spark.dataSource.register(ExtremaTiles)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a setting of queries, not of the start
    cells = spark.read.format("extrematiles").options(path=path, rows=r.rows, cols=r.cols, levels=",".join(map(str, store.spec.tile.levels))).load()
    return cells.where("row >= 100 AND row < 300 AND col < 50 AND value >= 1")


add("source_pushdown", _source, f"WITH {duckdb_ctes('event_count')} SELECT row, col, value FROM dense WHERE row >= 100 AND row < 300 AND col < 50 AND value >= 1")


def _crop(spark: SparkSession, sf_dir: str, at: tuple[int, int, int, int]) -> DataFrame:
    return st.decode(whole.crop(stored(spark, sf_dir, "ship_ledger_0")[1], *at))


for _key, _at in (("", (100, 900, 10, 80)), ("_aligned", (64, 1300, 0, 70))):
    add(f"crop_window{_key}", lambda s, d, a=_at: _crop(s, d, a), f"WITH {duckdb_ctes('ship_ledger_0')} SELECT row - {_at[0]} AS row, col - {_at[2]} AS col, value FROM dense WHERE row BETWEEN {_at[0]} AND {_at[1]} AND col BETWEEN {_at[2]} AND {_at[3]}")


def _grids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A raster written as text grids, one a tile, and read back as one raster; tiles without data have no file."""
    from .sources.grids import read_grids, write_grids

    r = raster(spark, sf_dir, "event_peak_0")
    path = fresh_path(spark, "grids")
    write_grids(r.cells, path, r.rows, r.cols, TILE)
    return read_grids(spark, path, r.rows, glob="*.txt").where("value is not null")


add("text_grids", _grids, f"WITH {duckdb_ctes('event_peak_0')} SELECT row::BIGINT AS row, col::BIGINT AS col, value::BIGINT AS value FROM cells")


# volumes: days, hours and users -----------------------------------------------------------------------------------
VOLUME_SQL = "v AS (SELECT row // 24 AS t, row % 24 AS row, col, value FROM dense)"
BOXES = [(1, 0, 9, 0, 23, 0, 40, 1, 9), (2, 5, 20, 8, 17, 30, 120, 0, 0), (3, 12, 12, 3, 3, 0, 200, 2, 3), (4, 4, 2, 0, 5, 0, 5, 0, 9), (5, 0, 29, 0, 23, 0, 149, 3, 9)]


def _volume(spark: SparkSession, sf_dir: str) -> volume.VolumeStore:
    r = raster(spark, sf_dir, "event_count")
    cells = r.cells.select(F.expr("row div 24").alias("t"), F.expr("row % 24").alias("row"), "col", "value")
    return volume.encode_volume(cells, (30, 24, r.cols), 2, 16)


def _volume_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = _volume(spark, sf_dir)
    points = spark.range(POINTS).select(F.col("id").alias("qid"), *(F.pmod(workloads.mix(k), F.lit(n)).cast("long").alias(a) for k, (a, n) in enumerate(zip(volume.AXES, store.extents))))
    return volume.volume_cells(store, points)


def _volume_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    asked = spark.createDataFrame(BOXES, "qid long, t1 long, t2 long, r1 long, r2 long, c1 long, c2 long, vb long, ve long")
    found = volume.search_volume(_volume(spark, sf_dir), asked)
    for name, a, b in (("t", "t1", "t2"), ("row", "r1", "r2"), ("col", "c1", "c2")):
        found = found.withColumn(name, F.explode(F.sequence(a, b)))
    return found.select("qid", "t", "row", "col")


add("volume_cells", _volume_points, f"WITH {duckdb_ctes('event_count')}, {VOLUME_SQL}, p AS (SELECT i AS qid, {workloads.mix_sql(0)} % 30 AS t, {workloads.mix_sql(1)} % 24 AS row, {workloads.mix_sql(2)} % (SELECT cols FROM dims) AS col FROM (SELECT unnest(range({POINTS}::BIGINT)) AS i)) SELECT qid, t, row, col, value FROM p JOIN v USING (t, row, col)")
add("volume_windows", _volume_windows, f"WITH {duckdb_ctes('event_count')}, {VOLUME_SQL} SELECT qid, t, row, col FROM (VALUES {', '.join(map(str, BOXES))}) b(qid, t1, t2, r1, r2, c1, c2, vb, ve) JOIN v ON t BETWEEN t1 AND t2 AND row BETWEEN r1 AND r2 AND col BETWEEN c1 AND c2 AND value BETWEEN vb AND ve")


def _nodata(policy: str, sentinel: int | None = None) -> Query:
    """Hours without events hold no data, and come back as null."""
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        r = raster(spark, sf_dir, "event_peak_0")
        return values.decode_with_nodata(*values.encode_with_nodata(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), TILE), policy, sentinel), sentinel=sentinel)

    return run


_absent = f"WITH {duckdb_ctes('event_peak_0')} SELECT d.row, d.col, c.value::BIGINT AS value FROM dense d LEFT JOIN cells c ON c.row = d.row AND c.col = d.col"
add("nodata_sentinel", _nodata("sentinel", -1), _absent)
add("nodata_mask", _nodata("mask"), _absent)
add("quantised_prices", lambda s, d: s.read.parquet(f"{d}/orders.parquet").select("o_orderkey", values.quantise(F.col("o_totalprice"), 1, -5000).alias("tenths"), values.quantise(F.col("o_totalprice"), -2).alias("hundreds")), "SELECT o_orderkey, floor(o_totalprice::DECIMAL(30, 10) * 10)::BIGINT - 5000 AS tenths, floor(o_totalprice::DECIMAL(30, 10) / 100)::BIGINT AS hundreds FROM orders")


def _zonal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trade flow, rolled up from nations to regions."""
    nation = spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.col("n_nationkey").cast("long").alias("row"), F.col("n_regionkey").cast("long").alias("region"))
    cells = st.decode(stored(spark, sf_dir, "trade_flow")[1])
    return cells.join(F.broadcast(nation), "row").rollup("region", "row").agg(F.sum("value").alias("total"))


add("sql_zonal_rollup", _zonal, f"WITH {duckdb_ctes('trade_flow')} SELECT n_regionkey::BIGINT AS region, row, sum(value)::BIGINT AS total FROM dense JOIN nation ON n_nationkey = row GROUP BY ROLLUP (region, row)")


def _algebra(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells where users' running counts exceed ten times the hour's count: two rasters, cell by cell."""
    a = st.decode(stored(spark, sf_dir, "event_ledger")[1])
    b = st.decode(stored(spark, sf_dir, "event_count")[1]).withColumnRenamed("value", "now")
    return a.join(b, ["row", "col"]).where("now > 0 AND value > 10 * now").select("row", "col", (F.col("value") - F.col("now")).alias("before"))


add("sql_raster_algebra", _algebra, f"WITH {duckdb_ctes('event_ledger', '_a')}, {duckdb_ctes('event_count', '_b')} SELECT a.row, a.col, a.value - b.value AS before FROM dense_a a JOIN dense_b b ON a.row = b.row AND a.col = b.col WHERE b.value > 0 AND a.value > 10 * b.value")
add("sql_top_cells", lambda s, d: raster(s, d, "ship_ledger_0").cells.orderBy(F.desc("value"), "row", "col").limit(25), f"WITH {duckdb_ctes('ship_ledger_0')} SELECT row, col, value FROM dense ORDER BY value DESC, row, col LIMIT 25")
add("sql_threshold_difference", lambda s, d: (lambda t: q.search_range(t, 0, 40).exceptAll(q.search_range(t, 0, 20)))(stored(s, d, "ship_ledger_m1")[1]), f"WITH {duckdb_ctes('ship_ledger_m1')} SELECT row, col FROM dense WHERE value BETWEEN 21 AND 40")


def _cubed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trade between regions, with all subtotals."""
    region = spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.col("n_nationkey").cast("long").alias("key"), F.col("n_regionkey").cast("long").alias("region"))
    cells = st.decode(stored(spark, sf_dir, "trade_flow")[1])
    both = cells.join(F.broadcast(region.toDF("row", "buyer")), "row").join(F.broadcast(region.toDF("col", "seller")), "col")
    return both.cube("buyer", "seller").agg(F.sum("value").alias("total"))


add("sql_zonal_cube", _cubed, f"WITH {duckdb_ctes('trade_flow')} SELECT a.n_regionkey::BIGINT AS buyer, b.n_regionkey::BIGINT AS seller, sum(value)::BIGINT AS total FROM dense JOIN nation a ON a.n_nationkey = row JOIN nation b ON b.n_nationkey = col GROUP BY CUBE (a.n_regionkey, b.n_regionkey)")


def _sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by hour of the day, by user, and in all, in one pass over the decoded raster."""
    cells = st.decode(stored(spark, sf_dir, "event_count")[1]).where("value > 0")
    return spark.sql("SELECT row % 24 AS hour, col AS user, sum(value) AS total FROM {cells} GROUP BY GROUPING SETS ((row % 24), (col), ())", cells=cells)


add("sql_grouping_sets", _sets, f"WITH {duckdb_ctes('event_count')} SELECT row % 24 AS hour, col AS \"user\", sum(value)::BIGINT AS total FROM dense WHERE value > 0 GROUP BY GROUPING SETS ((row % 24), (col), ())")


def _as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event with the latest order of its user's customer at or before it: one exchange, no range join."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("user_id").cast("long").alias("who"), F.col("ts").cast("timestamp").alias("at"), F.lit(1).alias("kind"), "event_id", F.lit(None).cast("long").alias("price"))
    o = spark.read.parquet(f"{sf_dir}/orders.parquet").groupBy(F.col("o_custkey").cast("long").alias("who"), F.col("o_orderdate").cast("timestamp").alias("at")).agg(F.max(values.quantise(F.col("o_totalprice"), 0)).alias("price"))
    both = e.unionByName(o.select("who", "at", F.lit(0).alias("kind"), F.lit(None).cast("long").alias("event_id"), "price"))
    last = F.last("price", ignorenulls=True).over(Window.partitionBy("who").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("latest", last).where("kind = 1").select("event_id", "latest")


add("sql_as_of_join", _as_of, "WITH o AS (SELECT o_custkey AS who, o_orderdate AS at, max(floor(o_totalprice::DECIMAL(30, 10))::BIGINT) AS price FROM orders GROUP BY ALL) SELECT event_id, price AS latest FROM events e ASOF LEFT JOIN o ON o.who = e.user_id AND e.ts >= o.at")


def _moving(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sum of a supplier's lines over the seven days up to each, from the stored raster."""
    cells = st.decode(stored(spark, sf_dir, "ship_count")[1])
    week = Window.partitionBy("col").orderBy("row").rowsBetween(-6, 0)
    return cells.withColumn("week", F.sum("value").over(week)).where("col % 10 = 3").select("row", "col", "week")


add("sql_moving_week", _moving, f"WITH {duckdb_ctes('ship_count')} SELECT row, col, week FROM (SELECT row, col, sum(value) OVER (PARTITION BY col ORDER BY row ROWS BETWEEN 6 PRECEDING AND CURRENT ROW)::BIGINT AS week FROM dense) WHERE col % 10 = 3")


def _lateral(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of the tiles of the first column of tiles, by a table function in SQL."""
    from .functions.register import register

    store = stored(spark, sf_dir, "price_grid_1", tile=16)[1]
    register(spark, store.spec)
    return spark.sql("SELECT c.* FROM {tiles} t, LATERAL tile_cells(t.tile_row, t.tile_col, t.vmin, t.vmax, t.shape, t.maxgap, t.mingap, t.starts, t.ones) c WHERE t.tile_col = 0", tiles=store.tiles)


add("sql_lateral_cells", _lateral, f"WITH {duckdb_ctes('price_grid_1')} SELECT row, col, value FROM dense WHERE col < 16")


TILE_COLUMNS = "t.vmin, t.vmax, t.shape, t.maxgap, t.mingap, t.starts, t.ones"


def _cell_at(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first cell of every tile, by a function in SQL."""
    from .functions.register import register

    store = stored(spark, sf_dir, "price_grid_1", tile=16)[1]
    register(spark, store.spec)
    return spark.sql(f"SELECT tile_row * 16 AS row, tile_col * 16 AS col, cell_at({TILE_COLUMNS}, 0L, 0L) AS value FROM {{tiles}} t", tiles=store.tiles)


add("sql_cell_at", _cell_at, f"WITH {duckdb_ctes('price_grid_1')} SELECT row, col, value FROM dense WHERE row % 16 = 0 AND col % 16 = 0")


def _packed_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums of order keys' customers, packed group by group by an aggregate in SQL and read back by place.

    A group is packed in pieces of neighbouring rows, so that none outgrows a task; codes move once for all their places.
    """
    from .functions.register import register

    register(spark, st.spec_of(1, 1, raster(spark, sf_dir, "trade_flow").fanouts()))
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    cut = f"SELECT o_orderkey % 50 AS part, monotonically_increasing_id() div {relational.PIECE}L AS piece, o_custkey FROM {{orders}}"
    packed = "SELECT part, piece, slc_pack(o_custkey) AS codes FROM r GROUP BY part, piece"
    return spark.sql(f"WITH r AS ({cut}), p AS ({packed}), v AS (SELECT part, explode(slc_take(codes, sequence(0L, slc_size(codes) - 1))) AS v FROM p) SELECT part, sum(v) AS total, count(*) AS n FROM v GROUP BY part", orders=orders)


add("sql_packed_groups", _packed_groups, "SELECT o_orderkey % 50 AS part, sum(o_custkey)::BIGINT AS total, count(*) AS n FROM orders GROUP BY 1")


def _untouched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tiles that no window meets."""
    r, store = stored(spark, sf_dir, "ship_ledger_0")
    met = q.decide(store, workloads.windows(spark, r, 10, CAP)).select("tile_row", "tile_col")
    return store.index.select("tile_row", "tile_col").join(met, ["tile_row", "tile_col"], "left_anti")


add("sql_untouched_tiles", _untouched, f"WITH {duckdb_ctes('ship_ledger_0')}, {workloads.windows_sql(10, CAP)} SELECT DISTINCT row // {TILE} AS tile_row, col // {TILE} AS tile_col FROM dense WHERE NOT EXISTS (SELECT 1 FROM windows WHERE row // {TILE} BETWEEN r1 // {TILE} AND r2 // {TILE} AND col // {TILE} BETWEEN c1 // {TILE} AND c2 // {TILE})")


def _presence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many users had events in each hour, from bitmaps that are joined piece by piece."""
    cells = st.decode(stored(spark, sf_dir, "event_count")[1]).where("value > 0")
    pieces = cells.groupBy("row", F.bitmap_bucket_number("col").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("col")).alias("bits"))
    return pieces.groupBy("row").agg(F.sum(F.bitmap_count("bits")).alias("users"))


add("sql_presence_bitmaps", _presence, f"WITH {duckdb_ctes('event_count')} SELECT row, count(DISTINCT col) AS users FROM dense WHERE value > 0 GROUP BY row")


def _observed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tiles opened and windows met, counted while another result is made."""
    from pyspark.sql import Observation

    r, store = stored(spark, sf_dir, "ship_ledger_0")
    seen = Observation("pruning")
    met = q.decide(store, workloads.windows(spark, r, WINDOWS)).observe(seen, F.count(F.lit(1)).alias("met"), F.count_if(F.col("decision") == "open").alias("opened"))
    met.write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(seen.get["met"], seen.get["opened"])], "met long, opened long")


add("observed_pruning", _observed, f"SELECT sum(n)::BIGINT AS met, coalesce(sum(n) FILTER (decision = 'open'), 0)::BIGINT AS opened FROM ({ORACLES['window_pruning_trace']})")


def _upserted(spark: SparkSession, sf_dir: str) -> DataFrame:
    r, store = stored(spark, sf_dir, "event_count")
    changed = spark.range(r.cols).select(F.lit(5).cast("long").alias("row"), F.col("id").alias("col"), (F.col("id") + 100).alias("value"))
    return st.decode(st.upsert(store, changed))


add("tile_upsert", _upserted, f"WITH {duckdb_ctes('event_count')} SELECT row, col, CASE WHEN row = 5 THEN col + 100 ELSE value END AS value FROM dense")
add("stream_event_count", lambda s, d: ev.finished(ev.hourly_counts(ev.stream_of(s, d)), "complete"), "SELECT date_diff('hour', TIMESTAMP '2024-01-01', ts) AS row, user_id AS col, count(*) AS value FROM events GROUP BY ALL")
add("stream_dedup", lambda s, d: ev.finished(ev.distinct_events(ev.stream_of(s, d)).select("event_id", "user_id"), "append"), "SELECT event_id, user_id FROM events")
add("stream_sessions", lambda s, d: ev.finished(ev.sessions(ev.stream_of(s, d)), "complete"), """WITH e AS (SELECT user_id, ts, coalesce(ts - lag(ts) OVER w > INTERVAL 30 MINUTE, true)::INT AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(opens) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e)
SELECT user_id, epoch_us(min(ts)) AS "begin", count(*) AS n FROM s GROUP BY user_id, k""")


add("stream_sliding", lambda s, d: ev.finished(ev.sliding_counts(ev.stream_of(s, d)), "complete"), "SELECT date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) - k AS row, count(*) AS n FROM events, range(6) t(k) GROUP BY ALL")
add("stream_static_join", lambda s, d: ev.finished(ev.with_names(ev.stream_of(s, d), s.read.parquet(f"{d}/customer.parquet")), "append"), "SELECT event_id, user_id, c_nationkey::BIGINT AS nation FROM events JOIN customer ON c_custkey = user_id")
add("stream_running_totals", lambda s, d: ev.finished(ev.running_totals(ev.stream_of(s, d)), "update").groupBy("user_id").agg(F.max("total").alias("total")), "SELECT user_id, count(*) AS total FROM events GROUP BY user_id")


def _kept_up(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The hourly raster after two batches of events, the second of which changes some of the first one's hours."""
    r = raster(spark, sf_dir, "event_count")
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("ts").cast("timestamp").alias("at"), F.col("user_id").cast("long").alias("user_id"))
    cut = F.lit("2024-01-16 05:30:00").cast("timestamp")
    return st.decode(ev.upserted_hours(spark, [e.where(F.col("at") < cut), e.where(F.col("at") >= cut)], st.spec_of(r.rows, r.cols, r.fanouts(), TILE)))


add("stream_tile_upsert", _kept_up, f"WITH {duckdb_ctes('event_count')} SELECT row, col, value FROM dense")


def _late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every tenth user's events of the first days come after all others, too late to count."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("ts").cast("timestamp").alias("at"), F.col("user_id").cast("long").alias("user_id"))
    late = (F.col("user_id") % 10 == 0) & (F.col("at") < F.lit("2024-01-10").cast("timestamp"))
    return ev.closed_hours(spark, [e.where(~late), e.where(late)])


add("stream_late_drop", _late, """WITH e AS (SELECT ts, user_id FROM events WHERE NOT (user_id % 10 = 0 AND ts < TIMESTAMP '2024-01-10'))
SELECT date_diff('hour', TIMESTAMP '2024-01-01', ts) AS row, user_id AS col, count(*) AS value FROM e
WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) FROM e) - INTERVAL 1 HOUR GROUP BY ALL""")
