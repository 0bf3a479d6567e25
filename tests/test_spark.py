import __spark_entry__ as entry
from extremagrid.baselines import frames
from extremagrid.operators import query as q
from extremagrid.operators import store as st
from extremagrid.operators import whole
from extremagrid.plans.schedule import Fanouts
from extremagrid.plans.workloads import points, windows
from extremagrid.sources.fields import raster

SF = "/root/testdata/sf0.001"


def test_window_matches_brute_force(spark):
    r = raster(spark, SF, "event_count")
    store = st.encode_tiles(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), 64))
    w = windows(spark, r, 10, 30)
    dense = st.decode(store)
    got = q.search_window(store, w, "cells")
    assert sorted(got.select("qid", "row", "col").collect()) == sorted(frames.brute_windows(dense, w).collect())
    p = points(spark, r, 50)
    assert sorted(q.get_cells(store, p).collect()) == sorted(frames.brute_cells(r.cells, p).collect())


def test_index_scan_reads_no_blobs(spark, tmp_path):
    r = raster(spark, SF, "price_grid_1")
    spec = st.spec_of(r.rows, r.cols, r.fanouts(), 16)
    path = str(tmp_path / "tiles")
    st.write(st.encode_tiles(r.cells, spec), path)
    store = st.read(spark, path, spec)
    plan = store.index._jdf.queryExecution().toString()
    assert "maxgap" not in plan.split("== Physical Plan ==")[1]
    assert store.tiles.count() == (-(-r.rows // 16)) ** 2
    assert q.get_cell(store, 3, 4) == {(x.row, x.col): x.value for x in r.cells.collect()}[3, 4]
    assert q.get_cell(store, -1, 0) is None


def test_edges(spark):
    cells = spark.createDataFrame([(0, 0, -5), (2, 1, None), (9, 9, 7)], "row long, col long, value long")
    store = st.encode_tiles(cells, st.spec_of(3, 2, Fanouts.single(2, 3, 2), 2))
    assert sorted((x.row, x.col, x.value) for x in st.decode(store).collect()) == [(0, 0, -5), (0, 1, 0), (1, 0, 0), (1, 1, 0), (2, 0, 0), (2, 1, 0)]
    p = spark.createDataFrame([(1, 0, 0), (2, 5, 0), (3, None, 0)], "qid long, row long, col long")
    assert {x.qid: x.value for x in q.get_cells(store, p).collect()} == {1: -5, 2: None, 3: None}
    w = spark.createDataFrame([(1, 0, 9, 0, 9, -9, 0), (2, 2, 1, 0, 1, 0, 0), (3, 0, 1, 0, 1, 4, 3)], "qid long, r1 long, r2 long, c1 long, c2 long, vb long, ve long")
    assert {x.qid: x.n for x in q.search_window(store, w, "count").collect()} == {1: 6, 2: 0, 3: 0}


def test_cells_beyond_any_bound_and_at_one_place(spark):
    """Open bounds hold the greatest longs; of cells at one place the greatest counts, in any order."""
    far = (1 << 62) + 5
    rows = [(0, 0, far), (1, 1, 9), (1, 1, 3), (3, 3, -2), (3, 3, -7)]
    for table in (rows, rows[::-1]):
        store = st.encode_tiles(spark.createDataFrame(table, "row long, col long, value long").repartition(3), st.spec_of(4, 4, Fanouts.single(2, 4, 4), 2))
        w = spark.createDataFrame([(1, 0, 3, 0, 3, None, None)], "qid long, r1 long, r2 long, c1 long, c2 long, vb long, ve long")
        got = {(r.row, r.col): r.value for r in q.search_window(store, w, "cells").collect()}
        assert got == {(r.row, r.col): r.value for r in q.region_values(store, w).collect()} and len(got) == 16
        assert (got[0, 0], got[1, 1], got[3, 3], got[2, 2]) == (far, 9, -2, 0)


def test_hot_tile_is_answered_in_pieces(spark, monkeypatch):
    """More queries of one tile than a row may hold, with equal ones among them."""
    monkeypatch.setattr(q, "PACK", 16)
    r = raster(spark, SF, "price_grid_1")
    store = st.saved(st.encode_tiles(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), 16)))
    p = spark.range(300).selectExpr("id % 150 as qid", "id % 3 as row", "id % 5 as col")
    cells = {(x.row, x.col): x.value for x in r.cells.collect()}
    got = q.get_cells(store, p).collect()
    assert len(got) == 300 and all(x.value == cells.get((x.row, x.col), 0) for x in got)
    assert q._met(store, p.selectExpr("0L as tile_row", "0L as tile_col", "qid"), ["qid"]).count() >= 300 / 16


def test_crop_is_a_store(spark):
    r = raster(spark, SF, "event_count")
    dense = {(x.row, x.col): x.value for x in r.cells.collect()}
    for kind in ("k2", "two_stage"):
        store = st.saved(st.encode_tiles(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(kind), 16)))
        for r1, r2, c1, c2 in ((0, 40, 0, 14), (16, 200, 0, 99), (33, 50, 3, 9)):
            part = st.saved(whole.crop(store, r1, r2, c1, c2))
            got = {(x.row + r1, x.col + c1): x.value for x in st.decode(part).collect()}
            assert got == {(a, b): dense.get((a, b), 0) for a in range(r1, r2 + 1) for b in range(c1, min(c2, r.cols - 1) + 1)}
            assert q.search_value(part, 1, "count").first().n == sum(v == 1 for v in got.values())


def test_plans_keep_blobs_in_place(spark):
    """Windows go down the crown by equi-joins, and small packed queries are broadcast to the tiles."""
    r = raster(spark, SF, "event_count")
    store = st.saved(st.encode_tiles(r.cells, st.spec_of(r.rows, r.cols, r.fanouts(), 16)))
    found = q.search_window(store, windows(spark, r, 10, 30), "count")
    found.collect()
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan
    answered = q.get_cells(store, spark.range(20).selectExpr("id as qid", "id as row", "id % 10 as col"))
    answered.collect()
    final = answered._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    assert "shape" in final and not any("hashpartitioning" in x and "shape" in x for x in final.splitlines())


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
