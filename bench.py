"""The experiment's workloads at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

queries: wall-clock seconds through Spark on the full ledger (build and write; 100,000 lookups; 10,000 windows
of up to 500 x 500). sweep: the same over rasters of three sizes and of 0 to 3 decimals (all twelve with BENCH_FULL=1) in both
configurations, with CPU seconds inside the structure for each lookup and window. head_to_head: on rasters of few values, CPU seconds inside the
earlier structures as multiples of the extrema tree's, all stored before the clock starts, and nodes visited likewise.
"""

import json
import os
import shutil
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
POINTS, WINDOWS, SIDE = 100_000, 10_000, 500
#: Of the head-to-head: the cube gives every cell that it finds as a point, so its windows are fewer and smaller.
FEW_WINDOWS, FEW_SIDE = 500, 100
#: All twelve rasters, or the largest at each precision and each size at whole numbers.
FULL = os.environ.get("BENCH_FULL") == "1"
PUBLISHED = {"forest": {"cells": "up to 3.8", "windows": "3 to 20"}, "cube": {"cells": "up to 3", "windows": "up to 34"}}


def main() -> None:
    own = f"/tmp/extremagrid-bench-{os.getpid()}"
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.checkpoint.dir", f"file://{own}").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from extremagrid.baselines import frames
    from extremagrid.operators import query as q
    from extremagrid.operators import store as st
    from extremagrid.plans import measures, workloads
    from extremagrid.shared import written
    from extremagrid.shipping import ship_package
    from extremagrid.sources.fields import Raster, raster

    ship_package(spark)

    def clock(action):
        begin = time.perf_counter()
        out = action()
        return out, round(time.perf_counter() - begin, 3)

    begun = time.perf_counter()
    tell = lambda *what: print(round(time.perf_counter() - begun, 1), *what, file=sys.stderr, flush=True)
    times, sweep = {}, []
    warm = raster(spark, SF, "price_grid_1")
    store = st.saved(st.encode_tiles(warm.cells, st.spec_of(warm.rows, warm.cols, warm.fanouts(), 64)))
    q.search_window(store, workloads.windows(spark, warm, 10, 20), "count").collect()
    for d, band, r in measures.ledgers(spark, SF):
        if not FULL and d and band < 3:
            continue
        r = Raster(r.name, r.rows, r.cols, written(r.cells, "raster"))
        asked_points, asked_windows = written(workloads.points(spark, r, POINTS), "points"), written(workloads.windows(spark, r, WINDOWS, SIDE), "windows")
        values = measures.raster_profile(r).first()["n_values"]
        for kind in ("k2", "two_stage"):
            spec = st.spec_of(r.rows, r.cols, r.fanouts(kind))
            store, build = clock(lambda s=spec: st.saved(st.encode_tiles(r.cells, s)))
            _, cells = clock(lambda t=store: q.get_cells(t, asked_points).agg(F.sum("value")).collect())
            _, windows = clock(lambda t=store: q.search_window(t, asked_windows, "count").agg(F.sum("n")).collect())
            size = measures.compression(store).first()
            cpu = {name: frames.work_of(store, asked).first() for name, asked in (("cell", asked_points), ("window", asked_windows))}
            sweep.append({"decimals": d, "band": band, "cells": r.rows * r.cols, "values": values, "kind": kind, "percent": round(size["percent"], 2), "overhead_percent": round(100 * size["overhead_bits"] / size["plain_bits"], 2), "build_s": build, "cells_s": cells, "windows_s": windows, "cpu_us_a_cell": round(1e6 * cpu["cell"]["seconds"] / POINTS, 3), "cpu_us_a_window": round(1e6 * cpu["window"]["seconds"] / WINDOWS, 1), "nodes_a_window": round(cpu["window"]["visited"] / WINDOWS, 1)})
            tell(sweep[-1])
            if (d, band) == (0, 3):
                times |= {f"build_{kind}": build, f"cells_100k_{kind}": cells, f"windows_10k_{kind}": windows}
    versus = {}
    for name in ("event_count", "event_ledger", "ship_ledger_m2"):
        r = raster(spark, SF, name)
        work = {(x["work"], x["kind"]): x for x in measures.head_to_head(spark, r, POINTS, FEW_WINDOWS, FEW_SIDE).collect()}
        bits = {x["kind"]: x["bits"] for x in measures.against_baselines(r, 256, ("forest", "cube")).collect()}
        versus[name] = {kind: {w: round(work[w, kind]["seconds"] / work[w, "extrema"]["seconds"], 2) for w in ("cells", "windows")} | {"nodes": round(work["windows", kind]["visited"] / max(1, work["windows", "extrema"]["visited"]), 2)} | ({"size": round(bits[kind] / bits["extrema"], 2)} if bits.get(kind) else {}) for kind in ("two_stage", "forest", "cube")}
        tell(name, versus[name])
        for w in ("cells", "windows"):
            times |= {f"cpu_{name}_{w}_{kind}": round(work[w, kind]["seconds"], 4) for kind in ("extrema", "forest", "cube")}
    shutil.rmtree(own, ignore_errors=True)
    print(json.dumps({"metric": "raster_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sweep": sweep, "head_to_head": versus, "published": PUBLISHED, "sf": SF}))


if __name__ == "__main__":
    main()
