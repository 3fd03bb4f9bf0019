"""Trees, queries, formats and streams on the small given tables."""

import random
import time

import pytest
from pyspark.sql import functions as F

from quadindex.operators import baselines, query, tree
from quadindex.operators import decompose as dec
from quadindex.plans.workloads import Given
from quadindex.sources import formats, model

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def given(spark):
    return Given(spark, SF)


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_tree_invariants(given):
    t = given.tree(6)
    nodes = {r["pos"]: r for r in t.nodes.collect()}
    cover = given.cover((1,), 6)
    assert sorted(nodes) == list(range(len(nodes)))
    assert sum(r["n_ids"] for r in nodes.values() if r["n_ids"] > 0) == cover.count() == t.ids.count()
    assert sum(r["n_children"] for r in nodes.values()) == len(nodes) - 1
    for r in nodes.values():
        assert (r["first_child"] == -1) == (r["n_children"] == 0) and (r["n_ids"] == -1) == (r["first_id"] == -1)
        for k in range(r["n_children"]):
            child = nodes[r["first_child"] + k]
            assert child["lev"] == r["lev"] + 1 and child["z"] // 4 == r["z"]
        assert r["n_ids"] > 0 or r["n_children"] > 0
    serial = baselines.serial_tree([(r["polygon_id"], r["z"], r["lev"]) for r in cover.collect()])
    ids = {r["pos"]: r["polygon_id"] for r in t.ids.collect()}
    assert {(r["lev"], r["z"]): [ids[r["first_id"] + k] for k in range(max(0, r["n_ids"]))] for r in nodes.values()} == {k: sorted(v) for k, v in serial.items()}


def test_build_methods_and_layouts(given):
    cover = given.cover((1, 2), 5)
    a, b = tree.build_tree(cover), tree.build_tree(cover, method="loop")
    assert rows(a.nodes) == rows(b.nodes) and rows(a.ids) == rows(b.ids)
    leaf = tree.build_tree(cover, layout="leaf_first").nodes
    assert rows(leaf.select("lev", "z", "n_children", "first_id", "n_ids")) == rows(a.nodes.select("lev", "z", "n_children", "first_id", "n_ids"))
    empty = tree.build_tree(cover.limit(0))
    assert empty.nodes.count() == 0 and tree.build_tree(cover.limit(0), method="loop").nodes.count() == 0
    assert tree.build_tree(dec.decompose(given.edges(1), 4, keep_outside=True)).ids.where("rel in ('A', 'H')").count() == 0


def test_tree_round_trip(given, spark, tmp_path):
    t = given.tree(5)
    tree.save_tree(t, str(tmp_path / "t"))
    back = tree.load_tree(spark, str(tmp_path / "t"))
    assert rows(back.nodes) == rows(t.nodes) and rows(back.ids) == rows(t.ids)


def test_strategies_agree_on_odd_windows(given, spark):
    t = given.tree(6)
    rng = random.Random(1)
    ws = [(i, *(lambda a, b, c, d: (min(a, b), min(c, d), max(a, b), max(c, d)))(*(2 * rng.randrange(65536) + 1 for _ in range(4)))) for i in range(40)]
    ws += [(100, 1, 1, 131071, 131071), (101, 200001, 200001, 200003, 200003), (102, 5, 5, 5, 5), (None, 1, 1, 3, 3)]
    w = spark.createDataFrame(ws, "query_id long, xmin long, ymin long, xmax long, ymax long")
    want = rows(query.range_query(w, t, "per_query"))
    for strategy in ("bfs", "zjoin", "dfs"):
        assert rows(query.range_query(w, t, strategy)) == want
    assert rows(query.range_query(w, t, "bfs", frontier_cap=300)) == want
    assert query.range_query(w.limit(0), t, "bfs").count() == 0
    none = tree.build_tree(given.cover((1,), 6).limit(0))
    assert query.range_query(w, none, "bfs").count() == 0 == query.range_query(w, none, "zjoin").count()


def test_true_pairs_are_candidates(given):
    a, b = given.edges(1), given.edges(2)
    cand = query.join_candidates(a, b, 6)
    true = query.refine(cand, a, b)
    snapped = baselines.mbr_candidates(a, b, snap_depth=6)
    assert true.join(cand, ["left_id", "right_id"], "left_anti").count() == 0
    assert cand.join(snapped, ["left_id", "right_id"], "left_anti").count() == 0
    by_mbr = baselines.mbr_candidates(a, b)
    assert rows(query.refine(by_mbr, a, b)) == rows(true)


def test_area_bounds_tighten(given):
    from quadindex.operators.measures import area_bounds

    e = given.edges(1)
    before = None
    for depth in (5, 6, 7):
        got = {r["polygon_id"]: r for r in area_bounds(dec.decompose(e, depth), e).collect()}
        assert all(2 * r["low"] <= r["area2"] <= 2 * r["high"] for r in got.values())
        if before:
            assert all(got[k]["low"] >= before[k]["low"] and got[k]["high"] <= before[k]["high"] for k in got)
        before = got


def test_stack_baseline_and_fanout(given):
    e = given.edges(1)
    want = rows(dec.decompose(e, 6).select("polygon_id", "z", "lev", "rel"))
    assert rows(baselines.stack_cover(e, 6).select("polygon_id", "z", "lev", "rel")) == want
    wide = baselines.stack_cover(e, 6, fanout=64, capacity=2)
    assert wide.agg(F.max("overflows")).first()[0] > 0
    assert rows(dec.merge_siblings(wide.select("polygon_id", "z", "lev", "rel"))) == want


def test_formats(given, spark, tmp_path):
    e = given.edges(1, 2)
    key = ["polygon_id", "ring_id", "is_hole", "x1", "y1", "x2", "y2"]
    want = rows(e.select(key))
    assert rows(formats.read_wkt(formats.to_wkt(e)).select(key)) == want
    assert rows(formats.read_geojson(formats.to_geojson(e)).select(key)) == want
    formats.to_wkt(e).selectExpr("concat_ws('\t', polygon_id, wkt) as value").write.text(str(tmp_path / "w"))
    assert rows(formats.read_wkt_lines(spark, str(tmp_path / "w")).select(key)) == want
    cover = given.cover((1,), 5)
    formats.write_cover(cover, str(tmp_path / "c"))
    assert rows(spark.read.parquet(str(tmp_path / "c")).select(cover.columns)) == rows(cover)
    assert formats.quadrants_to_wkt(cover).where("wkt like 'POLYGON((%'").count() == cover.count()


def test_shapes_of_all_kinds(spark):
    square = "1 1, 9 1, 9 9, 1 9, 1 1"
    rows = [
        (1, f"POLYGON (({square}))"),
        (2, f" polygon(({square}),(3 3,5 3,5 5,3 3)) "),
        (3, f"MULTIPOLYGON ((({square}), (3 3, 5 3, 5 5, 3 3)), ((21 21, 29 21, 29 29, 21 21)))"),
        (4, "POLYGON ((1 1, 9 1, 9 9))"),
        (5, "POLYGON ((1.5 1, 9 1, 9 9, 1.5 1))"),
        (6, "POLYGON EMPTY"),
        (7, None),
        (None, f"POLYGON (({square}))"),
        (8, "POLYGON ((1 1, 9 1, 9 9, 7 7))"),
        (9, "POINT (1 1)"),
        (10, "POLYGON ((1 1, 9 x, 9 9, 1 1))"),
        (11, f"POLYGON (({square})"),
    ]
    df = spark.createDataFrame(rows, "polygon_id long, wkt string")
    problems = {r["polygon_id"]: r["problem"] for r in formats.quarantine(df).collect()}
    assert problems == {4: "few points", 5: "not on the lattice", 6: "not a polygon", 7: "not a polygon", None: "no id", 8: "not closed", 9: "not a polygon", 10: "not a polygon", 11: "not a polygon"}
    rings = sorted((r["polygon_id"], r["ring_id"], r["is_hole"], r["n"]) for r in formats.read_wkt(df).groupBy("polygon_id", "ring_id", "is_hole").agg(F.count(F.lit(1)).alias("n")).collect())
    assert rings == [(1, 0, False, 4), (2, 0, False, 4), (2, 1, True, 3), (3, 0, False, 4), (3, 1, True, 3), (3, 2, False, 3)]
    geo = [(1, '{"type":"Polygon","coordinates":[[[1.5,1],[9,1],[9,9],[1.5,1]]]}'), (2, '{"type":"MultiPolygon","coordinates":[[[[1,1],[9,1],[9,9],[1,1]]],[[[21,21],[29,21],[29,29],[21,21]]]]}'), (3, '{"type":"Point","coordinates":[1,1]}'), (4, "nonsense")]
    g = spark.createDataFrame(geo, "polygon_id long, geojson string")
    assert {r["polygon_id"] for r in formats.quarantine(g, "geojson", "geojson").collect()} == {1, 3, 4}
    assert formats.read_geojson(g).select("polygon_id", "ring_id", "is_hole").distinct().count() == 2
    e = formats.read_geojson(g.where("polygon_id = 1"), extent=(0.0, 0.0, 16.0, 16.0)).orderBy("edge_no").first()
    assert (e["x1"], e["y1"], e["x2"], e["y2"]) == (2 * 6144 + 1, 2 * 4096 + 1, 2 * 36864 + 1, 2 * 4096 + 1)


def test_rings_that_are_no_rings(spark):
    v = [(1, 0, False, 1, 1), (1, 0, False, 9, 1), (2, 0, False, 1, 1), (2, 0, False, 3, 1), (2, 0, False, 5, 1), (None, 0, False, 1, 1)]
    v += [(3, 0, False, x, y) for x, y in ((1, 1), (9, 1), (9, 9))] + [(3, 1, True, x, y) for x, y in ((3, 3), (11, 3), (5, 5))]
    got = {(r["polygon_id"], r["ring_id"]): r["problem"] for r in formats.validate_rings(spark.createDataFrame(v, "polygon_id long, ring_id int, is_hole boolean, x long, y long")).collect()}
    assert got == {(1, 0): "few vertices", (2, 0): "no extent", (None, 0): "no id", (3, 0): None, (3, 1): "hole outside"}


def test_streams_equal_their_twins(given, spark):
    from quadindex.streaming import points as s

    t = given.tree(5)
    assert rows(s.run_available(s.located(s.event_stream(spark, SF), t, 5))) == rows(s.located(s.event_table(spark, SF), t, 5))
    assert rows(s.run_available(s.enter_leave(s.event_stream(spark, SF), 1, 1, 65535, 65535))) == rows(s.enter_leave_batch(s.event_table(spark, SF), 1, 1, 65535, 65535))
    w = given.windows()
    assert s.sessions(s.event_table(spark, SF)).agg(F.sum("n")).first()[0] == s.event_table(spark, SF).count()
    assert w.count() == given.table("orders").count()


def test_late_rows_are_dropped(spark, tmp_path):
    from quadindex.streaming import points as s

    # a batch drops what is behind the watermark that the batch before last has left
    days = ["2024-01-01", "2024-03-01", "2024-03-02", "2024-01-02", "2024-03-03"]
    for i, d in enumerate(days):
        spark.sql(f"select {i}L as event_id, timestamp_ntz'{d}' as ts, 1L as user_id, 'a' as event_type, 1D as value, '' as props").write.mode("append").parquet(str(tmp_path / "e"))
        time.sleep(0.05)
    got = s.run_available(s.once_per_event(s.event_stream(spark, str(tmp_path), "e", files_per_batch=1), "1 day"))
    assert sorted(r["event_id"] for r in got.collect()) == [0, 1, 2, 4]


def test_plans_stay_in_the_jvm(given):
    """No Python, no Cartesian product and some whole-stage code in the hot paths."""
    t = given.tree(5)
    cover = given.cover((1,), 5)
    for df in (query.range_query(given.windows(), t, "zjoin"), tree.build_tree(cover).nodes, dec.classify(cover.select("polygon_id", "z", "lev"), given.edges(1), "join"), query.quadrant_pairs(cover, t.nodes)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "CartesianProduct" not in plan and "Pandas" not in plan


def test_snapping(spark):
    x, y = model.snap_to_lattice(F.lit(-180.0), F.lit(90.0), (-180.0, -90.0, 180.0, 90.0))
    assert tuple(spark.range(1).select(x, y).first()) == (1, 131071)


def test_entry_works_without_the_training_data_folder(tmp_path):
    """With llm and the pipeline gone, the rest imports and lists its queries."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    shutil.copytree(root / "quadindex", tmp_path / "quadindex", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert 'tree_nodes' in q and set(o) <= set(q) and not any(n.startswith('op') or n == 'pipeline' for n in q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})


def test_polygons_have_one_recipe_at_every_size(spark):
    for sf in ("sf0.001", "sf0.1"):  # 6,000 and 600,000 lineitem rows
        e = model.edges(spark, f"/root/testdata/{sf}", (3, 4)).select("polygon_id").distinct()
        ids = {r["polygon_id"] for r in e.collect()}
        assert {i for i in ids if i >= 40_000_000} <= {40_000_000 + k for k in range(5)}
        assert {i for i in ids if i < 40_000_000} <= {30_000_000 + k for k in range(25)}


def test_counts_and_samples_cover_all_groups(spark, given, monkeypatch):
    from quadindex.plans import workloads as w

    monkeypatch.setattr(w, "ALL_DEPTHS", (4, 5))
    got = {(r["max_depth"], r["grp"]): r["n"] for r in w.QUERIES["quadrant_counts_all"](spark, SF).collect()}
    assert set(got) == {(d, g) for d in (4, 5) for g in (1, 2, 3, 4)}
    assert all(got[5, g] == given.cover((g,), 5).count() for g in (3, 4))

    samples = []
    monkeypatch.setattr(w, "_sampled", lambda cover, s: samples.extend(s) or cover)
    monkeypatch.setattr(w, "TREE_DEPTH", 5)
    cover = w.QUERIES["tree_sample_build_all"](spark, SF)
    assert {r[0] for r in cover.selectExpr("polygon_id div 10000000").distinct().collect()} == {1, 2, 3, 4}
    assert sorted(samples) == [(seed, p) for seed in range(4) for p in range(10, 15)]
