"""Codes, relations and kernels against plain Python."""

import random

import pytest
from pyspark.sql import functions as F

from quadindex.functions import codes
from quadindex.operators import baselines
from quadindex.operators import decompose as dec

SCHEMA = "polygon_id long, ring_id int, is_hole boolean, edge_no long, x1 long, y1 long, x2 long, y2 long"


def ring(pid, rid, points, hole=False):
    return [(pid, rid, hole, i, *a, *b) for i, (a, b) in enumerate(zip(points, points[1:] + points[:1], strict=True))]


def square(pid, rid, x, y, w, hole=False):
    """Corners at the centres of cells x, y and x + w, y + w."""
    return ring(pid, rid, [(2 * a + 1, 2 * b + 1) for a, b in ((x, y), (x + w, y), (x + w, y + w), (x, y + w))], hole)


def random_polygons(seed, n, cells=1 << 16):
    rng = random.Random(seed)
    rows = []
    for pid in range(n):
        k = rng.randrange(3, 12)
        rows += ring(pid, 0, [(2 * rng.randrange(cells) + 1, 2 * rng.randrange(cells) + 1) for _ in range(k)])
    return rows


def test_codes(spark):
    cells = [(0, 0), (1, 0), (0, 1), (65535, 65535), (12345, 54321)]
    df = spark.createDataFrame(cells, "x long, y long").withColumn("z", codes.morton_encode(F.col("x"), F.col("y")))
    for r in df.select("x", "y", "z", *[c.alias(n) for c, n in zip(codes.morton_decode(F.col("z")), ("dx", "dy"), strict=True)]).collect():
        assert r["z"] == sum((r["x"] >> b & 1) << 2 * b | (r["y"] >> b & 1) << 2 * b + 1 for b in range(16))
        assert (r["dx"], r["dy"]) == (r["x"], r["y"])


def test_common_depth_by_hand(spark):
    """Four-bit words: a grid of 4 x 4 cells."""
    cases = [((0, 0), (1, 1), 1), ((1, 1), (2, 2), 0), ((2, 2), (3, 2), 1), ((3, 1), (3, 1), 2)]
    for a, b, want in cases:
        z1, z2 = (codes.morton_encode(F.lit(x), F.lit(y)) for x, y in (a, b))
        assert spark.range(1).select(codes.common_depth(z1, z2, 2)).first()[0] == want


def test_overlap_is_nesting(spark):
    rng = random.Random(0)
    rows = []
    for _ in range(300):
        l1, l2 = rng.randrange(5), rng.randrange(5)
        rows.append((rng.randrange(4**l1), l1, rng.randrange(4**l2), l2))
    df = spark.createDataFrame(rows, "z1 long, l1 int, z2 long, l2 int")
    a, b = codes.quadrant_box(F.col("z1"), F.col("l1")), codes.quadrant_box(F.col("z2"), F.col("l2"))
    boxes = (a[0] < b[2]) & (b[0] < a[2]) & (a[1] < b[3]) & (b[1] < a[3])
    assert df.where(codes.codes_overlap(F.col("z1"), F.col("l1"), F.col("z2"), F.col("l2")) != boxes).count() == 0


def test_relations_by_hand(spark):
    """A square of 8 x 8 cells at (16, 16) with a hole of 2 cells in a 16-fold grid: every relation occurs."""
    w = 1 << 12  # a depth-4 cell has this many finest cells
    rows = square(1, 0, w * 2 + 9, w * 2 + 9, w * 8)
    rows += square(1, 1, w * 4 + 9, w * 4 + 9, w * 3, hole=True)
    rows += square(1, 2, w * 8 + 100, w * 8 + 100, w // 8, hole=True)
    edges = [(r[1], r[2], *r[4:]) for r in rows]
    df = spark.createDataFrame(rows, SCHEMA)
    quads = spark.range(256).select(F.lit(1).cast("long").alias("polygon_id"), F.col("id").alias("z"), F.lit(4).alias("lev"))
    want = {z: baselines.relation(edges, *baselines._box(z, 4, 16)) for z in range(256)}
    assert set(want.values()) == set("ACBHE")
    for kernel in ("join", "array", "auto"):
        assert {r["z"]: r["rel"] for r in dec.classify(quads, df, kernel).collect()} == want


def test_touching_a_corner_is_a_border(spark):
    # the diagonal from (1, 3) to (3, 1) passes through the lattice point (2, 2), a corner of four finest cells
    rows = ring(1, 0, [(1, 3), (3, 1), (7, 7)])
    edges = [(r[1], r[2], *r[4:]) for r in rows]
    assert all(baselines.relation(edges, x, y, 2) == "C" for x in (0, 2) for y in (0, 2))


@pytest.mark.parametrize("seed", range(3))
def test_kernels_and_serial_agree_on_wild_polygons(spark, seed):
    """Self-crossing polygons of any size, on a coarse lattice so that edges often meet corners."""
    rows = random_polygons(seed, 12, 1 << 16)
    coarse = [(p, r, h, e, *((c // 8192) * 8192 + 1 for c in xy)) for p, r, h, e, *xy in rows]
    rows += [(p + 100, *rest) for p, *rest in coarse if rest[3:5] != rest[5:7]]
    df = spark.createDataFrame(rows, SCHEMA).where("x1 <> x2 or y1 <> y2")
    own = {}
    for r in df.collect():
        own.setdefault(r["polygon_id"], []).append((r["ring_id"], r["is_hole"], r["x1"], r["y1"], r["x2"], r["y2"]))
    want = set()
    for s in dec.seed_quadrants(df, 5).collect():
        want |= {(s["polygon_id"], *q) for q in baselines.serial_cover(own[s["polygon_id"]], s["z"], s["lev"], 5)[0]}
    for kernel in ("sweep", "clip", "join", "array"):
        assert {tuple(r) for r in dec.decompose(df, 5, kernel=kernel).select("polygon_id", "z", "lev", "rel").collect()} == want


def test_edges_of_the_domain(spark):
    full = square(1, 0, 0, 0, 65535)
    tiny = square(2, 0, 40000, 40000, 1)
    point = ring(3, 0, [(2 * 77 + 1, 2 * 77 + 1), (2 * 77 + 1, 2 * 78 + 1), (2 * 78 + 1, 2 * 77 + 1)])
    twins = square(4, 0, 1000, 1000, 5000) + square(5, 0, 1000, 1000, 5000)
    df = spark.createDataFrame(full + tiny + point + twins + [(None, 0, False, 0, 1, 1, 3, 3)], SCHEMA)
    for depth in (0, 1, 6):
        got = {}
        for r in dec.decompose(df, depth).collect():
            got.setdefault(r["polygon_id"], set()).add((r["z"], r["lev"], r["rel"]))
        assert set(got) == {1, 2, 3, 4, 5} and got[4] == got[5]
        assert all(x[1] <= depth for v in got.values() for x in v)
        if depth == 0:
            assert got[1] == {(0, 0, "C")}
    assert dec.decompose(df.limit(0), 5).count() == 0
    assert rows_of(dec.decompose(df, 6, frontier_cap=50)) == rows_of(dec.decompose(df, 6)) == rows_of(dec.decompose(df, 6, kernel="clip"))


def rows_of(df):
    return {tuple(r) for r in df.select("polygon_id", "z", "lev", "rel").collect()}


@pytest.mark.parametrize("cap", [1, 6, 7, 800])
def test_any_cap_ends_after_few_rounds(spark, cap):
    """Twelve squares; with a cap of c, n live quadrants take n / c rounds, and one more for each frontier's rest."""
    depth = 2 if cap == 1 else 3
    df = spark.createDataFrame([r for p in range(12) for r in square(p, 0, 3000 * p + 9, 30000 + 99 * p, 20000)], SCHEMA)
    plain, capped = [], []
    want = rows_of(dec.decompose(df, depth, observe=lambda k, t: plain.append(t.count())))
    got = rows_of(dec.decompose(df, depth, frontier_cap=cap, observe=lambda k, t: capped.append(t.count())))
    assert got == want and sum(capped) == sum(plain)
    assert all(n <= 4 * cap for n in capped) and len(capped) <= 2 * sum(plain) // (4 * cap) + depth + 2


def test_outside_leaves_and_resumption_of_all_kernels(spark):
    rows = square(1, 0, 5000, 7000, 30000) + square(1, 1, 9000, 9000, 3000, hole=True) + square(1, 2, 20000, 20000, 100, hole=True) + random_polygons(8, 1)[:0]
    df = spark.createDataFrame(rows, SCHEMA)
    want = rows_of(dec.decompose(df, 6, kernel="join", keep_outside=True))
    assert want == rows_of(dec.decompose(df, 6, kernel="sweep", keep_outside=True)) == rows_of(dec.decompose(df, 6, kernel="clip", keep_outside=True))
    assert {r[3] for r in want} == set("AHBC") or {r[3] for r in want} == set("AHBCE")
    for kernel in ("clip", "join"):
        assert rows_of(dec.resume(dec.decompose(df, 4), df, 4, 6, kernel=kernel)) == rows_of(dec.decompose(df, 6))
    for wrong in ({"kernel": "sweep", "frontier_cap": 3}, {"kernel": "magic"}, {"frontier_cap": 0}):
        with pytest.raises(ValueError):
            dec.decompose(df, 4, **wrong)
