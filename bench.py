"""Headline queries on local[$BENCH_CPUS]; prints one JSON line.

Decomposition of the four polygon groups, all levels at once and level by level, tree building on sampled quadrants,
window and polygon queries, a spatial join filter, and serial baselines at a size they can manage; ``experiments.py`` has
the reference's whole sweeps. Times are for writing all rows to nowhere, inputs derived
beforehand, as in the reference's experiments (which leave loading out).
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Depth limit by group.
DEPTHS = {1: 9, 2: 9, 3: 8, 4: 8}
#: Deeper limits, as in the reference's experiments, for the kernel of all levels at once.
DEEP = {1: 10, 2: 12, 3: 12, 4: 12}


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from quadindex.operators import baselines, query, tree
    from quadindex.operators import decompose as dec
    from quadindex.plans.workloads import Given, quadrant_sample
    from quadindex.session import written

    took: dict[str, float] = {}
    facts: dict[str, int] = {}

    def run(name: str, fn):
        start = time.perf_counter()
        out = fn()
        out.write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - start, 3)
        return out

    g = Given(spark, SF_DIR)
    covers = {}
    for k, depth in DEPTHS.items():
        e = g.edges(k)
        covers[k] = written(run(f"decompose_g{k}_d{depth}", lambda e=e, depth=depth: dec.decompose(e, depth)), f"cover{k}")
        facts[f"cover_rows_g{k}"] = covers[k].count()
    for k, depth in DEEP.items():
        facts[f"cover_rows_g{k}_d{depth}"] = run(f"decompose_g{k}_d{depth}", lambda k=k, depth=depth: dec.decompose(g.edges(k), depth)).count()
    every = covers[1].unionByName(covers[2]).unionByName(covers[3]).unionByName(covers[4])
    for p in (16, 20):
        some = written(quadrant_sample(every, 1 << p, 0), "sample")
        for method in ("closure", "loop"):
            run(f"tree_{method}_2e{p}", lambda some=some, method=method: tree.build_tree(some, method).nodes)
    built = tree.build_tree(covers[1])
    t = tree.Tree(written(built.nodes, "nodes"), written(built.ids, "ids"), written(built.levels, "levels"))
    for n in (1_000, 100_000):
        w = written(g.windows(n), "windows")
        run(f"range_bfs_{n}", lambda w=w: query.range_query(w, t, "bfs"))
        run(f"range_zjoin_{n}", lambda w=w: query.range_query(w, t, "zjoin"))
    nations = written(g.query_nations(), "nations")
    run("polygon_query_code", lambda: query.polygon_query(nations, t, 8))
    run("polygon_query_box", lambda: query.polygon_query(nations, t, 8, "box"))
    run("join_candidates_d7", lambda: query.join_candidates(g.edges(1), g.edges(2), 7))
    run("mbr_candidates", lambda: baselines.mbr_candidates(g.edges(1), g.edges(2)))
    few = written(g.edges(2).where("polygon_id < 20000020"), "few")  # what the serial code can manage
    rows = few.join(dec.seed_quadrants(few, 7), "polygon_id").toPandas()
    own = [(pid, [(int(r), bool(b), *map(int, xy)) for r, b, *xy in p[["ring_id", "is_hole", "x1", "y1", "x2", "y2"]].itertuples(index=False)], int(p.z.iloc[0]), int(p.lev.iloc[0])) for pid, p in rows.groupby("polygon_id")]
    start = time.perf_counter()
    facts["serial_rows"] = len(baselines.serial_covers(iter(own), 7))
    took["serial_20_polygons_g2_d7"] = round(time.perf_counter() - start, 3)
    run("level_wise_20_polygons_g2_d7", lambda: dec.decompose(few, 7, kernel="clip"))
    run("sweep_20_polygons_g2_d7", lambda: dec.decompose(few, 7))
    run("stack_baseline_g2_d6", lambda: baselines.stack_cover(g.edges(2), 6))
    run("level_wise_g2_d6", lambda: dec.decompose(g.edges(2), 6, kernel="clip"))
    run("sweep_g2_d6", lambda: dec.decompose(g.edges(2), 6))

    size = Path(SF_DIR).name.removeprefix("sf")
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "facts": facts, "sf": size}))
    spark.stop()


if __name__ == "__main__":
    main()
