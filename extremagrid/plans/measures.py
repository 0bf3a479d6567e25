"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import frames
from ..operators.store import Store, encode_tiles, saved, space_report, spec_of
from ..shared import written
from ..sources.fields import Raster, raster
from . import workloads
from .relational import with_parent

#: Parts of the size; others (offsets, headers) are what reading takes beside the sequences.
COUNTED = ("shape", "directory", "maxima", "minima", "root")


def raster_profile(r: Raster) -> DataFrame:
    """name, n_rows, n_cols, n_values (absent cells count as a value, 0)."""
    agg = r.cells.agg(F.count_distinct("value").alias("v"), F.count(F.lit(1)).alias("n"), F.max((F.col("value") == 0).cast("int")).alias("zero"))
    missing = (F.col("n") < r.rows * r.cols) & (F.coalesce("zero", F.lit(0)) == 0)
    return agg.select(F.lit(r.name).alias("name"), F.lit(r.rows).cast("long").alias("n_rows"), F.lit(r.cols).cast("long").alias("n_cols"), (F.col("v") + missing.cast("int")).cast("long").alias("n_values"))


def compression(store: Store) -> DataFrame:
    """bits, plain_bits, percent, bits_per_cell, overhead_bits (offsets and headers, beside the bits)."""
    of = lambda *names: F.sum(F.when(F.col("component").isin(*names), F.col("bits")).otherwise(0))
    total = space_report(store).agg(of(*COUNTED).alias("bits"), of("plain32").alias("plain_bits"), of("offsets", "headers").alias("overhead_bits"))
    return total.select("bits", "plain_bits", (F.col("bits") * 100 / F.col("plain_bits")).alias("percent"), (F.col("bits") * 32 / F.col("plain_bits")).alias("bits_per_cell"), "overhead_bits")


def ledgers(spark: SparkSession, sf_dir: str, decimals=range(4), bands=(1, 2, 3)) -> list[tuple[int, int, Raster]]:
    """(decimals, band, raster): the grid of the experiment. Running totals are summed once; a band is its first rows,
    and fewer decimals are a quotient."""
    r = raster(spark, sf_dir, "ship_ledger_3")
    cells = written(r.cells, "ledger")
    out = []
    for d in decimals:
        for band in bands:
            rows = r.rows * band // 3
            part = cells.where(F.col("row") < rows).withColumn("value", F.call_function("div", F.col("value"), F.lit(10 ** (3 - d)).cast("long")))
            out.append((d, band, Raster(f"ship_ledger_{d}", rows, r.cols, part)))
    return out


def sweep(spark: SparkSession, sf_dir: str, decimals=range(4), bands=(1, 2, 3), kinds=("k2", "two_stage")) -> DataFrame:
    """decimals, band, n_rows, n_cols, n_values, kind, bits, percent, overhead_bits over size bands and decimals of the ledger."""
    out = None
    for d, band, part in ledgers(spark, sf_dir, decimals, bands):
        told = raster_profile(part).select("n_rows", "n_cols", "n_values")
        for kind in kinds:
            size = compression(encode_tiles(part.cells, spec_of(part.rows, part.cols, part.fanouts(kind))))
            row = told.join(size, how="cross").select(F.lit(d).alias("decimals"), F.lit(band).alias("band"), "n_rows", "n_cols", "n_values", F.lit(kind).alias("kind"), "bits", "percent", "overhead_bits")  # one row each
            out = row if out is None else out.unionByName(row)
    return out


def against_baselines(r: Raster, tile: int = 64, kinds=("forest", "cube", "plain", "deflate", "zone")) -> DataFrame:
    """kind, bits, status: sizes of the tree and of each baseline over the same tiles."""
    spec = spec_of(r.rows, r.cols, r.fanouts(), tile)
    own = compression(encode_tiles(r.cells, spec)).select(F.lit("extrema").alias("kind"), "bits", F.lit("built").alias("status"))
    for kind in kinds:
        own = own.unionByName(frames.baseline_bits(r.cells, spec, kind))
    return own


def head_to_head(spark: SparkSession, r: Raster, points: int, windows: int, max_side: int, tile: int = 256, kinds=("forest", "cube")) -> DataFrame:
    """work (cells or windows), kind, queries, found, visited, seconds: CPU seconds inside each structure, all stored before."""
    spec = spec_of(r.rows, r.cols, r.fanouts(), tile)
    cells = written(r.cells, "cells")
    held = [saved(encode_tiles(cells, spec)), saved(encode_tiles(cells, spec_of(r.rows, r.cols, r.fanouts("two_stage"), tile)))]
    held += [frames.saved(frames.build(cells, spec, kind)) for kind in kinds]
    asked = {"cells": written(workloads.points(spark, r, points), "points"), "windows": written(workloads.windows(spark, Raster(r.name, r.rows, r.cols, cells), windows, max_side), "windows")}
    out = None
    for work, queries in asked.items():
        for k, one in enumerate(held):
            name = "two_stage" if k == 1 else F.col("kind")
            row = frames.work_of(one, queries).select(F.lit(work).alias("work"), (F.lit(name) if k == 1 else name).alias("kind"), "queries", "found", "visited", "seconds")
            out = row if out is None else out.unionByName(row)
    return out


def level_profile(nodes: DataFrame, fanouts) -> DataFrame:
    """level, n_nodes, n_mixed, max_gaps, min_gaps: nodes of each level, how many are mixed, and the sums of their gaps."""
    below = with_parent(nodes, fanouts)
    mixed = F.col("mixed") & (F.col("level") < len(fanouts.levels))
    return below.groupBy(F.col("level").cast("long").alias("level")).agg(F.count(F.lit(1)).alias("n_nodes"), F.count_if(F.col("mixed")).alias("n_mixed"), F.sum(F.col("pmax") - F.col("vmax")).alias("max_gaps"), F.sum(F.when(mixed, F.col("vmin") - F.col("pmin")).otherwise(0)).alias("min_gaps"))


def gap_bits(nodes: DataFrame, fanouts) -> DataFrame:
    """level, bits, n: how many maximum gaps of a level have so many bits (0 counts as one)."""
    gap = F.col("pmax") - F.col("vmax")
    return with_parent(nodes, fanouts).groupBy(F.col("level").cast("long").alias("level"), F.length(F.bin(gap)).cast("long").alias("bits")).agg(F.count(F.lit(1)).alias("n"))


def exchange_bytes(r: Raster, store: Store) -> DataFrame:
    """kind, bytes: what an exchange moves of a raster: its cells as rows of three longs, or its encoded tiles."""
    cells = r.cells.agg((F.count(F.lit(1)) * 24).alias("bytes")).select(F.lit("cells").alias("kind"), "bytes")
    blobs = sum((F.coalesce(F.octet_length(c), F.lit(0)) for c in ("shape", "maxgap", "mingap")), F.lit(8 * 8)) + 8 * (F.size("starts") + F.size("ones"))
    return cells.unionByName(store.tiles.agg(F.sum(blobs).cast("long").alias("bytes")).select(F.lit("tiles").alias("kind"), "bytes"))


def quantisation_error(frame: DataFrame, column: str, decimals: int) -> DataFrame:
    """within: whether cutting to so many decimals is off by less than 10^-decimals everywhere."""
    cut = F.floor(F.col(column) * 10**decimals) / 10**decimals
    return frame.agg((F.max(F.abs(F.col(column) - cut)) < 10.0**-decimals + 1e-12).alias("within"))
