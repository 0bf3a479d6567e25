"""Points and windows of the experiments: the same integer arithmetic in Spark and in DuckDB."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shared import written
from ..sources.fields import Raster
from .relational import ranked

# A multiplier and an offset for each stream, and the modulus.
A = [2654435761, 2246822519, 3266489917, 668265263, 374761393, 1597334677]
B = [40503, 60493, 19937, 86028, 51787, 77291]
MODULUS = 4294967291


def mix(stream: int) -> Column:
    x = (F.col("id") + 1) * F.lit(A[stream]) + F.lit(B[stream])
    return F.call_function("div", F.pmod(x, F.lit(MODULUS)), F.lit(4096).cast("long"))


def mix_sql(stream: int) -> str:
    return f"((((i + 1) * {A[stream]} + {B[stream]}) % {MODULUS}) // 4096)"


def points(spark: SparkSession, raster: Raster, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("qid"), F.pmod(mix(0), F.lit(raster.rows)).cast("long").alias("row"), F.pmod(mix(1), F.lit(raster.cols)).cast("long").alias("col"))


def points_sql(n: int) -> str:
    """CTE points, after dims."""
    return f"points AS (SELECT i AS qid, {mix_sql(0)} % (SELECT rows FROM dims) AS row, {mix_sql(1)} % (SELECT cols FROM dims) AS col FROM (SELECT unnest(range({n}::BIGINT)) AS i))"


def windows(spark: SparkSession, raster: Raster, n: int, max_side: int | None = None) -> DataFrame:
    """qid, r1, r2, c1, c2, vb, ve; value bounds are distinct values of the raster (0 where cells are absent) at two ranks."""
    side_r, side_c = (min(max_side, max(1, d // 2)) if max_side else None for d in (raster.rows, raster.cols))
    cell_count = raster.cells.count()
    values = raster.cells.select("value").distinct()
    if cell_count < raster.rows * raster.cols:
        values = values.unionByName(spark.range(1).select(F.col("id").alias("value"))).distinct()
    order = written(ranked(values), "ranks")
    count = order.count()
    base = spark.range(n).select("id", *(F.pmod(mix(k), F.lit(m)).alias(f"m{k}") for k, m in ((0, raster.rows), (2, raster.cols), (4, count), (5, count))), *(F.pmod(mix(k), F.lit(m)).alias(f"m{k}") for k, m in ((1, side_r or raster.rows), (3, side_c or raster.cols))))
    second = {1: F.least(F.col("m0") + F.col("m1"), F.lit(raster.rows - 1)) if side_r else F.col("m1"), 3: F.least(F.col("m2") + F.col("m3"), F.lit(raster.cols - 1)) if side_c else F.col("m3")}
    shaped = base.select(F.col("id").alias("qid"), F.least("m0", second[1]).alias("r1"), F.greatest("m0", second[1]).alias("r2"), F.least("m2", second[3]).alias("c1"), F.greatest("m2", second[3]).alias("c2"), F.least("m4", "m5").alias("k1"), F.greatest("m4", "m5").alias("k2"))
    low = order.select(F.col("rank").alias("k1"), F.col("value").alias("vb"))
    high = order.select(F.col("rank").alias("k2"), F.col("value").alias("ve"))
    return shaped.join(low, "k1").join(high, "k2").select("qid", "r1", "r2", "c1", "c2", "vb", "ve")


def windows_sql(n: int, max_side: int | None = None) -> str:
    """CTEs ranked and windows, after dims and dense."""
    cap = lambda d: f"least({max_side}, greatest(1, {d} // 2))" if max_side else d
    r = f"least(m0 + m1 % {cap('rows')}, rows - 1)" if max_side else "m1 % rows"
    c = f"least(m2 + m3 % {cap('cols')}, cols - 1)" if max_side else "m3 % cols"
    return f"""ranked AS (SELECT value, row_number() OVER (ORDER BY value) - 1 AS rank FROM (SELECT DISTINCT value FROM dense)),
drawn AS (SELECT i, rows, cols, {mix_sql(0)} % rows AS m0, {mix_sql(1)} AS m1, {mix_sql(2)} % cols AS m2, {mix_sql(3)} AS m3, {mix_sql(4)} % (SELECT count(*) FROM ranked) AS m4, {mix_sql(5)} % (SELECT count(*) FROM ranked) AS m5 FROM (SELECT unnest(range({n}::BIGINT)) AS i), dims),
windows AS (SELECT i AS qid, least(m0, {r}) AS r1, greatest(m0, {r}) AS r2, least(m2, {c}) AS c1, greatest(m2, {c}) AS c2, a.value AS vb, b.value AS ve FROM drawn JOIN ranked a ON a.rank = least(m4, m5) JOIN ranked b ON b.rank = greatest(m4, m5))"""
