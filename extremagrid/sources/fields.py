"""Rasters on the given tables, each defined once as SQL for both Spark and DuckDB.

In the texts, [table] is a table, DIV the integer quotient, DAYS(x) and HOURS(x) the day and
hour number, ROWS and COLS the extents (scalar subqueries in DuckDB, numbers in Spark).
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..plans.schedule import Fanouts


@dataclass(frozen=True)
class Field:
    """dims: SQL of one row (rows, cols); cells: SQL of row, col, value; absent cells are 0."""

    dims: str
    cells: str
    tables: tuple[str, ...]


@dataclass(frozen=True)
class Raster:
    """Cells (row, col, value; absent: 0) with their extents."""

    name: str
    rows: int
    cols: int
    cells: DataFrame

    def fanouts(self, kind: str = "k2") -> Fanouts:
        if kind == "two_stage":
            return Fanouts.two_stage(4, 2, 4, self.rows, self.cols)
        return Fanouts.single(int(kind[1:]), self.rows, self.cols)


GRID = "(SELECT id DIV COLS AS row, id % COLS AS col FROM GRID_IDS)"


def _ledger(counts: str, both: bool) -> str:
    total = "sum(q) OVER (PARTITION BY col ORDER BY row ROWS UNBOUNDED PRECEDING)"
    down = f"(SELECT g.row, g.col, {total} AS q FROM (SELECT g.row, g.col, coalesce(k.q, 0) AS q FROM {GRID} g LEFT JOIN ({counts}) k ON g.row = k.row AND g.col = k.col) g)"
    if both:
        down = f"(SELECT row, col, sum(q) OVER (PARTITION BY row ORDER BY col ROWS UNBOUNDED PRECEDING) AS q FROM {down} x)"
    return f"SELECT row, col, CAST(q AS BIGINT) AS q FROM {down} y"


def _folded(table: str, key: str, value: str, where: str = "") -> tuple[str, str]:
    dims = f"SELECT w AS rows, w AS cols FROM (SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM [{table}]) x"
    return dims, f"SELECT {key} DIV COLS AS row, {key} % COLS AS col, CAST({value} AS BIGINT) AS value FROM [{table}] {where}"


SHIP = "SELECT DAYS(l_shipdate) AS row, l_suppkey AS col, CAST(sum(l_quantity) AS BIGINT) AS q FROM [lineitem] GROUP BY 1, 2"
SHIP_DIMS = "SELECT CAST(2500 AS BIGINT) AS rows, CAST(max(s_suppkey) + 1 AS BIGINT) AS cols FROM [supplier]"
HOUR_DIMS = "SELECT CAST(720 AS BIGINT) AS rows, CAST(max(user_id) + 1 AS BIGINT) AS cols FROM [events]"
HOURS = "SELECT HOURS(ts) AS row, user_id AS col, CAST(count(*) AS BIGINT) AS q FROM [events] GROUP BY 1, 2"


def _fields() -> dict[str, Field]:
    out = {}
    ledger = _ledger(SHIP, True)
    for d in range(-2, 4):
        out[f"ship_ledger_{d}".replace("-", "m")] = Field(SHIP_DIMS, f"SELECT row, col, q DIV CAST({10 ** (3 - d)} AS BIGINT) AS value FROM ({ledger}) z", ("lineitem", "supplier"))
    out["ship_count"] = Field(SHIP_DIMS, "SELECT DAYS(l_shipdate) AS row, l_suppkey AS col, CAST(count(*) AS BIGINT) AS value FROM [lineitem] GROUP BY 1, 2", ("lineitem", "supplier"))
    out["event_count"] = Field(HOUR_DIMS, f"SELECT row, col, q AS value FROM ({HOURS}) x", ("events",))
    for d in range(3):
        out[f"event_peak_{d}"] = Field(HOUR_DIMS, f"SELECT HOURS(ts) AS row, user_id AS col, CAST(max(greatest(floor(value * {10**d}), 0)) AS BIGINT) AS value FROM [events] GROUP BY 1, 2", ("events",))
    out["event_ledger"] = Field(HOUR_DIMS, f"SELECT row, col, q AS value FROM ({_ledger(HOURS, False)}) z", ("events",))
    for d in range(2):
        out[f"price_grid_{d}"] = Field(*_folded("part", "p_partkey", "round(p_retailprice * 10)" if d else "floor(p_retailprice)"), ("part",))
    out["order_noise"] = Field(*_folded("orders", "o_orderkey", "floor(o_totalprice)"), ("orders",))
    out["order_day"] = Field(*_folded("orders", "o_orderkey", "DAYS(o_orderdate) + 3000"), ("orders",))
    for d in range(4):
        out[f"vector_grid_{d}"] = Field("SELECT CAST(max(vec_id) + 1 AS BIGINT) AS rows, CAST(64 AS BIGINT) AS cols FROM [embeddings]", f"SELECT row, CAST(col AS BIGINT) AS col, CAST(floor((x + 1) * {10**d}) AS BIGINT) AS value FROM (SELECT vec_id AS row, EACH_OF(embedding)) y", ("embeddings",))
    for name in ("quality", "toxic"):
        dims, _ = _folded("documents", "doc_id", "0")
        out[f"label_mask_{name}"] = Field(dims, f"SELECT doc_id DIV COLS AS row, doc_id % COLS AS col, CAST(max({name}) AS BIGINT) AS value FROM [labels] WHERE {name} = 1 GROUP BY doc_id", ("documents", "labels"))
    out["trade_flow"] = Field("SELECT CAST(count(*) AS BIGINT) AS rows, CAST(count(*) AS BIGINT) AS cols FROM [nation]", "SELECT CAST(c_nationkey AS BIGINT) AS row, CAST(s_nationkey AS BIGINT) AS col, CAST(count(*) AS BIGINT) AS value FROM [lineitem] JOIN [orders] ON l_orderkey = o_orderkey JOIN [customer] ON o_custkey = c_custkey JOIN [supplier] ON l_suppkey = s_suppkey GROUP BY 1, 2", ("lineitem", "orders", "customer", "supplier", "nation"))
    out["turn_length"] = Field("SELECT CAST(max(conv_id) + 1 AS BIGINT) AS rows, CAST(max(turn) + 1 AS BIGINT) AS cols FROM [conversations]", "SELECT conv_id AS row, turn AS col, CAST(max(length(text)) AS BIGINT) AS value FROM [conversations] GROUP BY 1, 2", ("conversations",))
    out["page_weight"] = Field(*_folded("pages", "page_id", "length(html)"), ("pages",))
    out["doc_size"] = Field(*_folded("documents", "doc_id", "n_chars"), ("documents",))
    return out


FIELDS = _fields()


def _spark_sql(text: str) -> str:
    text = re.sub(r"EACH_OF\((\w+)\)\)", r"posexplode(\1) AS (col, e) FROM [embeddings])", text).replace("(x + 1)", "(CAST(e AS DOUBLE) + 1)")
    text = re.sub(r"DAYS\((\w+)\)", r"CAST(date_diff(CAST(\1 AS DATE), DATE'1995-01-01') AS BIGINT)", text)
    text = re.sub(r"HOURS\((\w+)\)", r"timestampdiff(HOUR, TIMESTAMP_NTZ'2024-01-01 00:00:00', \1)", text)
    return re.sub(r"\[(\w+)\]", r"{\1}", text.replace(" DIV ", " div "))


def raster(spark: SparkSession, sf_dir: str, name: str) -> Raster:
    """The raster of this name over the tables in `sf_dir`; only its extents are computed now."""
    field = FIELDS[name]
    tables = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in field.tables}
    used = lambda text: {t: f for t, f in tables.items() if f"{{{t}}}" in text}
    dims = spark.sql(_spark_sql(field.dims), **used(_spark_sql(field.dims))).first()
    rows, cols = int(dims["rows"]), int(dims["cols"])
    text = field.cells.replace("GRID_IDS", "{grid_ids}").replace("COLS", f"CAST({cols} AS BIGINT)").replace("ROWS UNBOUNDED", "rows unbounded").replace("ROWS", str(rows))
    more = {"grid_ids": spark.range(rows * cols)} if "grid_ids" in text else {}
    text = _spark_sql(text)
    return Raster(name, rows, cols, spark.sql(text, **used(text), **more))


def duckdb_ctes(name: str, alias: str = "") -> str:
    """CTEs dims{alias}(rows, cols), cells{alias} and dense{alias} (row, col, value; every cell) for DuckDB."""
    field = FIELDS[name]
    dims = re.sub(r"\[(\w+)\]", r"\1", field.dims)
    text = field.cells.replace("ROWS UNBOUNDED", "rows unbounded").replace("GRID_IDS", f"(SELECT unnest(range(rows * cols)) AS id FROM dims{alias}) ids").replace("COLS", f"(SELECT cols FROM dims{alias})")
    text = re.sub(r"SELECT vec_id AS row, EACH_OF\((\w+)\)\)", r"SELECT vec_id AS row, unnest(range(0, 64)) AS col, CAST(unnest(\1) AS DOUBLE) AS x FROM embeddings)", text)
    text = re.sub(r"DAYS\((\w+)\)", r"date_diff('day', DATE '1995-01-01', CAST(\1 AS DATE))", text)
    text = re.sub(r"HOURS\((\w+)\)", r"date_diff('hour', TIMESTAMP '2024-01-01 00:00:00', \1)", text)
    text = re.sub(r"\[(\w+)\]", r"\1", text.replace(" DIV ", " // "))
    grid = f"(SELECT id // (SELECT cols FROM dims{alias}) AS row, id % (SELECT cols FROM dims{alias}) AS col FROM (SELECT unnest(range(rows * cols)) AS id FROM dims{alias}))"
    return f"dims{alias} AS ({dims}), cells{alias} AS ({text}), dense{alias} AS (SELECT g.row::BIGINT AS row, g.col::BIGINT AS col, coalesce(c.value, 0)::BIGINT AS value FROM {grid} g LEFT JOIN cells{alias} c ON g.row = c.row AND g.col = c.col)"
