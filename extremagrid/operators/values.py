"""From measured values to the integers that a raster holds, and back; cells without data."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import Spec, Store, decode, encode_tiles

#: What becomes of cells that are null or absent.
POLICIES = ("zero", "sentinel", "mask")


def quantise(value: Column, decimals: int = 0, offset: int = 0) -> Column:
    """`value` cut (towards minus infinity) to so many decimals, as a long in units of the last one, plus `offset`.

    Through DECIMAL, so that 0.29 keeps two decimals as 29. Negative decimals cut digits before the point. Null stays null.
    """
    exact = value.cast("decimal(30,10)")
    scaled = exact * F.lit(10**decimals).cast("decimal(8,0)") if decimals >= 0 else exact / F.lit(10**-decimals).cast("decimal(8,0)")
    return F.floor(scaled).cast("long") + F.lit(offset).cast("long")


def restored(cell: Column, decimals: int = 0, offset: int = 0) -> Column:
    """The value at the lower end of a quantised cell."""
    return (cell - F.lit(offset).cast("long")).cast("decimal(28,0)") / F.lit(10**decimals).cast("decimal(8,0)") if decimals > 0 else (cell - offset) * 10**-decimals


def encode_with_nodata(cells: DataFrame, spec: Spec, policy: str = "zero", sentinel: int | None = None) -> tuple[Store, Store | None]:
    """(store, mask) of cells (row, col, value) of which null and absent ones hold no data.

    zero: they are 0, and can't be told from others. sentinel: values are kept as their distance to a number that
    none of them has, so that no data is 0 and costs nothing in blocks without any. mask: zero, and a second
    raster of 0 and 1, whose large uniform blocks take no room, tells where data are.
    """
    if policy not in POLICIES or policy == "sentinel" and sentinel is None:
        raise ValueError(policy)
    if policy == "sentinel":
        return encode_tiles(cells.withColumn("value", F.col("value").cast("long") - F.lit(sentinel)), spec), None
    mask = encode_tiles(cells.where("value is not null").select("row", "col", F.lit(1).cast("long").alias("value")), spec) if policy == "mask" else None
    return encode_tiles(cells, spec), mask


def decode_with_nodata(store: Store, mask: Store | None = None, sentinel: int | None = None) -> DataFrame:
    """row, col, value of all cells of the extents; null where there are no data."""
    full = decode(store)
    if sentinel is not None:
        return full.withColumn("value", F.when(F.col("value") != 0, F.col("value") + F.lit(sentinel)))
    if mask is None:
        return full
    there = decode(mask).where("value = 1").select("row", "col", F.lit(True).alias("there"))
    return full.join(there, ["row", "col"], "left").select("row", "col", F.when(F.col("there"), F.col("value")).alias("value"))
