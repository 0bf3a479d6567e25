"""Queries on tables other than those that their SQL was written for."""

import os

import numpy as np

import __spark_entry__ as entry
from extremagrid.functions.splitcodes import SplitCodes
from extremagrid.plans import relational
from extremagrid.plans.schedule import Fanouts
from extremagrid.plans.workloads import points
from extremagrid.sources.fields import raster

SF = "/root/testdata/sf0.001"


def linked(tmp_path, *own):
    """A folder of the given tables but those that the test writes itself."""
    for name in os.listdir(SF):
        if name.removesuffix(".parquet") not in own:
            os.symlink(f"{SF}/{name}", tmp_path / name)
    return str(tmp_path)


def test_packed_groups_in_pieces(spark, tmp_path, monkeypatch):
    """A large group is packed in several pieces, and rows without a key are a group too."""
    monkeypatch.setattr(relational, "PIECE", 100)
    folder = linked(tmp_path, "orders")
    spark.range(1000).selectExpr("if(id % 10 = 0, null, if(id % 3 = 0, 7, id)) as o_orderkey", "id * id as o_custkey").write.parquet(f"{folder}/orders.parquet")
    want: dict = {}
    for k in range(1000):
        part = None if k % 10 == 0 else 7 if k % 3 == 0 else k % 50
        total, n = want.get(part, (0, 0))
        want[part] = total + k * k, n + 1
    found = entry.queries()["sql_packed_groups"](spark, folder)
    assert {x.part: (x.total, x.n) for x in found.collect()} == want


def test_relational_search_ends_lineage(spark):
    """No join's plan holds the levels above it, so the plan doesn't outgrow the driver with the levels."""
    cells = spark.range(400).selectExpr("id div 20 as row", "id % 20 as col", "(id * 37) % 50 as value")
    fanouts = Fanouts.single(2, 20, 20)
    windows = spark.createDataFrame([(1, 2, 15, 3, 19, 10, 30), (2, 0, 19, 0, 19, 0, 49), (3, 5, 5, 5, 5, 60, 70)], "qid long, r1 long, r2 long, c1 long, c2 long, vb long, ve long")
    nodes = relational.pyramid(cells, fanouts)
    found = relational.search_window_rel(nodes, windows, fanouts)
    joins = lambda frame: frame._jdf.queryExecution().analyzed().toString().count("Join ")
    assert joins(nodes) <= len(fanouts.levels) and joins(found) == 0
    got = sorted((x.qid, r, c) for x in found.collect() for r in range(x.r1, min(x.r2, 19) + 1) for c in range(x.c1, min(x.c2, 19) + 1))
    want = [(w.qid, r, c) for w in windows.collect() for r in range(w.r1, w.r2 + 1) for c in range(w.c1, w.c2 + 1) if w.vb <= (r * 20 + c) * 37 % 50 <= w.ve]
    assert got == sorted(want)


def large_grid(spark, tmp_path):
    """A folder with more parts than a side of 64 holds, and their prices in the padded side of 128."""
    folder = linked(tmp_path, "part")
    spark.range(4500).selectExpr("id as p_partkey", "900 + (id * 7919 % 1000) / 10 as p_retailprice").write.parquet(f"{folder}/part.parquet")
    prices = np.zeros((128, 128), np.int64)
    for k in range(4500):  # in rows of ceil(sqrt(4500)) cells
        prices[k // 68, k % 68] = 9000 + k * 7919 % 1000
    return folder, prices


def present(block, level=0, parent=(0, 0)):
    """(level, row, col, side, min, max, parent's min) of the nodes of one tree, row and col inside the block given first."""
    low, high, half = int(block.min()), int(block.max()), len(block) // 2
    yield level, 0, 0, len(block), low, high, parent[0]
    if low < high:
        for r, c in ((0, 0), (0, half), (half, 0), (half, half)):
            for depth, i, j, *rest in present(block[r : r + half, c : c + half], level + 1, (low, high)):
                yield depth, r + i, c + j, *rest


def test_lookup_levels_of_one_tree(spark, tmp_path):
    folder, prices = large_grid(spark, tmp_path)
    deepest = np.zeros((128, 128), np.int64)
    for level, r, c, side, *_ in present(prices):
        deepest[r : r + side, c : c + side] = np.maximum(deepest[r : r + side, c : c + side], level)
    asked = points(spark, raster(spark, folder, "price_grid_1"), 500).collect()
    found = {x.qid: x.levels for x in entry.queries()["cell_lookup_levels"](spark, folder).collect()}
    assert found == {x.qid: deepest[x.row, x.col] for x in asked} and max(found.values()) == 7


def test_directory_of_one_tree(spark, tmp_path):
    folder, prices = large_grid(spark, tmp_path)
    n = sum(0 < level < 7 for level, *_ in present(prices))
    words = -(-n // 256) * 8
    found = {x.directory: x.bits for x in entry.queries()["directory_tradeoff"](spark, folder).collect()}
    assert found == {"none": 0, "sparse": 32 * -(-words // 20), "dense": 96 * words // 8}


def test_min_bases_of_one_tree(spark, tmp_path):
    folder, prices = large_grid(spark, tmp_path)
    inner = [(low, high, least) for level, _, _, _, low, high, least in present(prices) if 0 < level < 7 and low < high]
    gaps = {"parent": [low - least for low, _, least in inner], "own": [high - low for low, high, _ in inner], "own_minus_one": [high - low - 1 for low, high, _ in inner]}
    found = {x.min_base: x.bits for x in entry.queries()["min_base_tradeoff"](spark, folder).collect()}
    assert found == {base: SplitCodes(np.array(v)).bits() for base, v in gaps.items()}
