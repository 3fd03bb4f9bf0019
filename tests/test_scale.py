"""What keeps the queries' work in proportion: joins that meet locally, bounded tasks, no broadcast of exploded rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from quadindex.operators import decompose as dec
from quadindex.operators import pairs, query, tree
from quadindex.plans import query_workloads
from quadindex.plans.workloads import Given

SF = "/root/testdata/sf0.001"
COVER = ["polygon_id", "z", "lev", "rel"]


@pytest.fixture(scope="module")
def given(spark):
    return Given(spark, SF)


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_ids_are_never_broadcast(given):
    t = given.tree(6)
    owned = tree.owned_ids(t, "pos")
    assert "Broadcast" not in owned._jdf.queryExecution().executedPlan().toString()
    assert owned.count() == t.ids.count()
    hits = query.range_query(given.windows(), t, "zjoin")
    assert rows(query.hit_ids(hits, t)) == rows(query.resolve_ids(hits, t).select("polygon_id").distinct())


def test_hits_find_their_ids_by_broadcast_and_by_shuffle(given, monkeypatch):
    t = given.tree(6)
    hits = query.range_query(given.windows(), t, "zjoin")
    near = query.resolve_ids(hits, t)
    assert "hashpartitioning(query_id" in (plan := near._jdf.queryExecution().executedPlan().toString()) and ", polygon_id" not in "".join(x for x in plan.splitlines() if "hashpartitioning" in x)
    monkeypatch.setattr(query, "BROADCAST_IDS", 0)
    assert rows(near) == rows(query.resolve_ids(hits, t))


def test_points_meet_few_edges_of_a_polygon(given):
    e = given.edges(3)
    tall, by_rows = query._by_rows(e)
    assert by_rows.count() <= 8 * e.count() and tall.count() == e.select("polygon_id").distinct().count()


def test_pairs_are_counted_in_parts(monkeypatch):
    rng = np.random.default_rng(1)

    def side(n):
        lev = rng.integers(0, 5, n)
        return rng.integers(0, 9, n), lev, rng.integers(0, 4**lev), rng.random(n) < 0.5

    left, right, want = side(60), side(70), {}
    for i, d, z, a in zip(*left, strict=True):
        for j, e, y, b in zip(*right, strict=True):
            low = min(d, e)
            if z >> 2 * (d - low) == y >> 2 * (e - low):
                n, inside, area = want.get((i, j), (0, 0, 0))
                own = 4 ** (17 - max(d, e))
                want[i, j] = n + 1, inside + own * bool(a and b), area + own
    for cap in (1, 50, 1 << 20):
        monkeypatch.setattr(pairs, "PAIRS", cap)
        monkeypatch.setattr(pairs, "COUNTERS", cap)
        got = [r for block in pairs.count_pairs(left, right) for r in zip(*block, strict=True)]
        assert {(r[0], r[1]): r[2:] for r in got} == want and len(got) == len(want)


def test_groups_are_split_and_chunked(given, monkeypatch):
    covers = [given.cover((k,), 6).select("polygon_id", "z", "lev", (F.col("rel") == "B").alias("inside")) for k in (1, 2)]
    want = rows(pairs.shared_quadrants(*covers))
    monkeypatch.setattr(pairs, "LEFT_ROWS", 20)
    monkeypatch.setattr(pairs, "RIGHT_ROWS", 20)
    assert rows(pairs.shared_quadrants(*covers)) == want


@pytest.mark.parametrize("step", [2, 3])
def test_fan_outs_without_rounds(given, monkeypatch, step):
    e, seen = given.edges(2), {"clip": [], None: []}
    want = rows(dec.decompose(e, 6, kernel="clip", split_levels=step, observe=lambda k, t: seen["clip"].append(rows(t.select(*COVER)))).select(*COVER))
    monkeypatch.setattr(dec, "_Clipped", None)
    got = rows(dec.decompose(e, 6, split_levels=step, observe=lambda k, t: seen[None].append(rows(t.select(*COVER)))).select(*COVER))
    assert got == want and [x for x in seen[None] if x] == [x for x in seen["clip"] if x]


def test_a_capped_round_is_one_step(given, monkeypatch):
    steps, step = [], dec._Clipped.step
    monkeypatch.setattr(dec._Clipped, "step", lambda self, *a: steps.append(self.n) or step(self, *a))
    got = dec.decompose(given.edges(2), 4, frontier_cap=5)
    assert rows(got) == rows(dec.decompose(given.edges(2), 4)) and len(steps) <= 4 and max(steps) > 5


def test_recursion_has_no_row_limit(given, spark):
    spark.conf.set("spark.sql.cteRecursionRowLimit", "50")
    try:
        assert rows(dec.decompose_recursive(given.edges(1), 4)) == rows(dec.decompose(given.edges(1), 4))
        assert spark.conf.get("spark.sql.cteRecursionRowLimit") == "50"
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")


def test_layers_share_the_windows_walk(spark, monkeypatch):
    trees, own = [], query.range_query
    monkeypatch.setattr(query_workloads.query, "range_query", lambda w, t, *a: trees.append(t) or own(w, t, *a))
    assert query_workloads.range_query_per_layer(spark, SF).count() > 1
    assert trees[0].nodes.count() == trees[0].nodes.select("lev", "z").distinct().count()


def test_a_join_leaves_no_covers_behind(spark):
    from quadindex import session

    Given(spark, SF).edges(1), Given(spark, SF).edges(2)
    before = set(session._LIVE)
    assert query_workloads.spatial_join_exact(spark, SF).count() > 0
    left = {p.rsplit("/", 1)[1].split("-")[0] for p in set(session._LIVE) - before}
    assert left == {"candidates", "crossing", "rest"}


def test_kept_tables_outlive_what_is_made_alone(spark):
    from quadindex import session

    def make():
        kept = session.once(spark, "alone", ("kept",), lambda: spark.range(3))
        return session.written(kept, "way").join(session.written(spark.range(1, 5), "way"), "id")

    before = set(session._LIVE)
    assert rows(session.alone(make, "end").df) == [(1,), (2,)]
    assert sorted(p.rsplit("/", 1)[1].split("-")[0] for p in set(session._LIVE) - before) == ["end", "kept"]
    assert session.once(spark, "alone", ("kept",), None).count() == 3
