"""The reference's experiments on a directory of given tables, one JSON line for each measurement.

    python experiments.py decomposition --groups 1 2 3 4 --depths 12 13 --cores 1 8 --runs 5
    python experiments.py tree --sizes 16 17 18 19 20 21
    python experiments.py windows --sizes 1000 5000 10000 50000 100000 --depths 12
    python experiments.py polygons --depths 9 10 11 12
    python experiments.py stacks --groups 1 2 3 4 --depths 8
    python experiments.py layers --sizes 1000 10000 --depths 9

Every number of cores is a process of its own with ``local[k]``: the same code on one core and on several. Times are
milliseconds, the mean of ``--runs`` runs, inputs derived and written beforehand. ``serial`` rows are plain Python on a few
polygons, with the number of them, because whole groups take it hours. A measurement that fails is reported as such and the
exit code is 1.
"""

from __future__ import annotations

import argparse
import json
import os
import subprocess
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"


class Runner:
    def __init__(self, args: argparse.Namespace, cores: int):
        from pyspark.sql import SparkSession

        from quadindex.plans.workloads import Given

        builder = SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", str(2 * cores)).config("spark.driver.memory", args.memory)
        self.spark = builder.config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
        self.spark.sparkContext.setLogLevel("ERROR")
        self.args, self.cores, self.failed = args, cores, False
        self.given = Given(self.spark, args.dir)

    def say(self, **what) -> None:
        print(json.dumps({"experiment": self.args.experiment, "cores": self.cores} | what), flush=True)

    def time(self, fn, **what) -> None:
        from quadindex.operators.measures import timed

        try:
            self.say(**what, ms=round(timed(fn, self.args.runs)), runs=self.args.runs)
        except Exception as e:  # noqa: BLE001  the others go on; the exit code tells
            self.failed = True
            self.say(**what, error=str(e)[:200])

    def tree(self, depth: int, groups: tuple[int, ...] = (1,)):
        from quadindex.operators import decompose, tree
        from quadindex.session import written

        t = tree.build_tree(written(decompose.decompose(self.given.edges(*groups), depth), "cover"))
        return tree.Tree(written(t.nodes, "nodes"), written(t.ids, "ids"), written(t.levels, "levels"))

    def few(self, edges, n: int):
        """Python's form of n polygons, with their enclosing quadrants' depth clamped to each depth asked for."""
        from quadindex.operators import decompose as dec

        ids = [r[0] for r in edges.select("polygon_id").distinct().orderBy("polygon_id").limit(n).collect()]
        rows = edges.where(edges.polygon_id.isin(ids)).join(dec.seed_quadrants(edges, 16), "polygon_id").toPandas()
        return [(pid, [(int(r), bool(b), *map(int, xy)) for r, b, *xy in p[["ring_id", "is_hole", "x1", "y1", "x2", "y2"]].itertuples(index=False)], int(p.z.iloc[0]), int(p.lev.iloc[0])) for pid, p in rows.groupby("polygon_id")]

    def decomposition(self) -> None:
        from quadindex.operators import baselines
        from quadindex.operators import decompose as dec

        for g in self.args.groups:
            e = self.given.edges(g)
            n_polygons = e.select("polygon_id").distinct().count()
            own = self.few(e, self.args.serial) if self.cores == 1 and self.args.serial else []
            for depth in self.args.depths:
                for kernel in self.args.kernels:
                    rows = dec.decompose(e, depth, kernel=kernel).count()
                    self.time(lambda e=e, depth=depth, kernel=kernel: dec.decompose(e, depth, kernel=kernel), group=g, depth=depth, kernel=kernel, polygons=n_polygons, quadrants=rows)
                if own:
                    start = time.perf_counter()
                    for pid, edges, z, lev in own:
                        baselines.serial_cover(edges, z >> 2 * max(0, lev - depth), min(lev, depth), depth)
                    self.say(group=g, depth=depth, kernel="serial", polygons=len(own), ms=round((time.perf_counter() - start) * 1000), runs=1)

    def tree_build(self) -> None:
        from quadindex.operators import baselines, decompose, tree
        from quadindex.plans.workloads import quadrant_sample
        from quadindex.session import written

        cover = written(decompose.decompose(self.given.edges(1, 2, 3, 4), self.args.depths[-1]), "cover")
        for p in self.args.sizes:
            for seed in range(self.args.seeds):
                some = written(quadrant_sample(cover, 1 << p, seed), "sample")
                for method in ("closure", "loop"):
                    self.time(lambda some=some, method=method: tree.build_tree(some, method).nodes, power=p, seed=seed, method=method, quadrants=some.count())
                if self.cores == 1:
                    rows = [tuple(r) for r in some.select("polygon_id", "z", "lev").toPandas().itertuples(index=False)]
                    start = time.perf_counter()
                    baselines.serial_tree(rows)
                    self.say(power=p, seed=seed, method="serial", ms=round((time.perf_counter() - start) * 1000), runs=1, quadrants=len(rows))

    def windows(self) -> None:
        from quadindex.operators import query
        from quadindex.session import written

        for depth in self.args.depths:
            t = self.tree(depth)
            for n in self.args.sizes:
                w = written(self.given.windows(n), "windows")
                for strategy in ("bfs", "zjoin"):
                    self.time(lambda w=w, t=t, strategy=strategy: query.range_query(w, t, strategy), depth=depth, windows=n, strategy=strategy)

    def polygons(self) -> None:
        from quadindex.operators import query
        from quadindex.session import written

        shapes = {"outline": written(self.given.query_region(), "region"), "countries": written(self.given.query_nations(), "nations")}
        for depth in self.args.depths:
            t = self.tree(depth)
            for name, edges in shapes.items():
                for test in ("code", "box"):
                    self.time(lambda edges=edges, t=t, test=test, depth=depth: query.polygon_query(edges, t, depth, test), depth=depth, query=name, test=test)

    def stacks(self) -> None:
        from quadindex.operators import baselines
        from quadindex.operators import decompose as dec

        for g in self.args.groups:
            e = self.given.edges(g)
            for depth in self.args.depths:
                for kernel in self.args.kernels:
                    self.time(lambda e=e, depth=depth, kernel=kernel: dec.decompose(e, depth, kernel=kernel), group=g, depth=depth, engine=kernel)
                self.time(lambda e=e, depth=depth: baselines.stack_cover(e, depth, 64, capacity=64), group=g, depth=depth, engine="stack, bounded", fanout=64)
                for fanout in (4, 16, 64):
                    self.time(lambda e=e, depth=depth, fanout=fanout: baselines.stack_cover(e, depth, fanout), group=g, depth=depth, engine="stack", fanout=fanout)

    def layers(self) -> None:
        """One shared tree against a loop over a tree for each layer, with visited pairs."""
        from pyspark.sql import functions as F

        from quadindex.operators import decompose, query, tree
        from quadindex.session import written
        from quadindex.sources import model

        depth = self.args.depths[-1]
        cover = written(decompose.decompose(self.given.edges(1), depth), "cover")
        layers = model.spark_sql(self.spark, self.args.dir, model.layers_sql(1))
        named = written(cover.join(layers, "polygon_id"), "layers")
        names = [r[0] for r in named.select("layer_id").distinct().collect()]

        def built(c):
            t = tree.build_tree(c)
            return tree.Tree(written(t.nodes, "nodes"), written(t.ids, "ids"), written(t.levels, "levels"))

        shared, own = built(cover), [built(named.where(F.col("layer_id") == k)) for k in names]
        for n in self.args.sizes:
            w = written(self.given.windows(n), "windows")
            for name, trees in (("shared", [shared]), ("one a layer", own)):
                seen = []

                def run(trees=trees, w=w, seen=seen):
                    out = None
                    for t in trees:
                        hits = query.range_query(w, t, "bfs", observe=lambda d, p: seen.append(p.count()))
                        out = hits if out is None else out.unionByName(hits)
                    return out

                self.time(run, depth=depth, windows=n, trees=len(trees), which=name)
                self.say(depth=depth, windows=n, which=name, visited_pairs=sum(seen) // max(1, self.args.runs))


def main() -> int:
    p = argparse.ArgumentParser(description=__doc__, formatter_class=argparse.RawDescriptionHelpFormatter)
    p.add_argument("experiment", choices=["decomposition", "tree", "windows", "polygons", "stacks", "layers"])
    p.add_argument("--dir", default="/root/testdata/sf0.1")
    p.add_argument("--groups", type=int, nargs="+", default=[1, 2, 3, 4])
    p.add_argument("--depths", type=int, nargs="+", default=[9])
    p.add_argument("--sizes", type=int, nargs="+", default=None)
    p.add_argument("--seeds", type=int, default=4)
    p.add_argument("--serial", type=int, default=5, help="polygons for plain Python; 0: none")
    p.add_argument("--kernels", nargs="+", default=["sweep", "clip"])
    p.add_argument("--cores", type=int, nargs="+", default=[os.cpu_count() or 1])
    p.add_argument("--runs", type=int, default=5)
    p.add_argument("--memory", default="12g")
    args = p.parse_args()
    args.sizes = args.sizes or ([16, 17, 18, 19, 20, 21] if args.experiment == "tree" else [1_000, 5_000, 10_000, 50_000, 100_000])
    if len(args.cores) > 1:
        rest = [a for a in sys.argv[1:]]
        at = rest.index("--cores")
        codes = [subprocess.run([sys.executable, __file__, *rest[:at], *rest[at + 1 + len(args.cores) :], "--cores", str(k)], check=False).returncode for k in args.cores]
        return max(codes)
    runner = Runner(args, args.cores[0])
    getattr(runner, {"tree": "tree_build"}.get(args.experiment, args.experiment))()
    runner.spark.stop()
    return int(runner.failed)


if __name__ == "__main__":
    sys.exit(main())
