"""Queries of the engine, by name: (spark, sf_dir) -> DataFrame, and the oracle SQL of each.

Covers and trees are derived once for an application and input directory. Depths follow the input sizes the oracles
can check cell by cell; ``bench.py`` goes deeper.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quadindex.functions import codes
from quadindex.operators import baselines, measures, primitives, query, tree
from quadindex.operators import decompose as dec
from quadindex.plans import oracle as o
from quadindex.session import once, table, written
from quadindex.sources import formats, model
from quadindex.sources.model import DEPTH

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

#: Depth limits by polygon group.
DEPTHS = {1: 9, 2: 10, 3: 10, 4: 10}
TREE_DEPTH = 7


def register(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLE_SQL[name] = sql
        return fn

    return add


class Given:
    """What the queries share for one directory."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def edges(self, *groups: int, holes: bool = True) -> DataFrame:
        return model.edges(self.spark, self.sf_dir, groups, holes)

    def cover(self, groups: tuple[int, ...], depth: int) -> DataFrame:
        return once(self.spark, self.sf_dir, ("cover", *groups, depth), lambda: dec.decompose(self.edges(*groups), depth), only=True)

    def tree(self, depth: int = TREE_DEPTH, groups: tuple[int, ...] = (1,)) -> tree.Tree:
        parts = {}

        def part(name: str) -> DataFrame:
            def make() -> DataFrame:
                if "t" not in parts:
                    parts["t"] = tree.build_tree(self.cover(groups, depth))
                return getattr(parts["t"], name)

            return once(self.spark, self.sf_dir, ("tree", name, *groups, depth), make)

        return tree.Tree(part("nodes"), part("ids"), part("levels"))

    def windows(self, n: int | None = None) -> DataFrame:
        return model.windows(self.spark, self.sf_dir, n)

    def table(self, name: str) -> DataFrame:
        return table(self.spark, self.sf_dir, name)

    def query_nations(self) -> DataFrame:
        """Edges of the group 3 polygons of the nations in region 2."""
        nations = self.table("nation").where("n_regionkey = 2").select("n_nationkey")
        k = F.col("polygon_id") - 30_000_000
        e = self.edges(3).withColumn("n_nationkey", k.cast("int"))
        return e.join(F.broadcast(nations), "n_nationkey", "left_semi").drop("n_nationkey")  # at most 25 nations

    def query_region(self) -> DataFrame:
        return self.edges(4).where("polygon_id = 40000001")


def quads(g: Given) -> DataFrame:
    """A quadrant for each order: (id, cx, cy, lev, z, v)."""
    cx, cy = F.expr("(o_orderkey * 2654435761 + 777) % 65536"), F.expr("(o_orderkey * 2246822519 + 999) % 65536")
    rows = g.table("orders").select(F.col("o_orderkey").alias("id"), cx.alias("cx"), cy.alias("cy"), F.expr("cast(o_orderkey % 17 as int)").alias("lev"), F.col("o_custkey").alias("v"))
    return rows.withColumn("z", codes.shift_right(codes.morton_encode(F.col("cx"), F.col("cy")), (F.lit(DEPTH) - F.col("lev")) * 2))


_BITS = " + ".join(f"((cx // {1 << b}) % 2) * {4**b} + ((cy // {1 << b}) % 2) * {2 * 4**b}" for b in range(DEPTH))
QUADS = f"quads as (select id, cx, cy, lev, ({_BITS}) // (4 ** (16 - lev))::bigint as z, v from (select o_orderkey as id, (o_orderkey * 2654435761 + 777) % 65536 as cx, (o_orderkey * 2246822519 + 999) % 65536 as cy, (o_orderkey % 17)::int as lev, o_custkey as v from orders) t)"


# --- codes and geometry


@register("morton_roundtrip", f"with {QUADS} select id, ({_BITS})::bigint as code, cx as x, cy as y from quads")
def morton_roundtrip(spark, sf_dir):
    q = quads(Given(spark, sf_dir)).withColumn("code", codes.morton_encode(F.col("cx"), F.col("cy")))
    x, y = codes.morton_decode(F.col("code"))
    return q.select("id", "code", x.alias("x"), y.alias("y"))


_SIDE = "(2 ** (17 - lev))::bigint"


@register("quadrant_bounds", f"with {QUADS} select id, lev, z, " + ", ".join(f"((c{a} // (2 ** (16 - lev))::bigint + {p}) * {_SIDE})::bigint as {a}{n}" for n, p in (("min", 0), ("max", 1)) for a in "xy") + " from quads")
def quadrant_bounds(spark, sf_dir):
    q = quads(Given(spark, sf_dir))
    box = codes.quadrant_box(F.col("z"), F.col("lev"))
    return q.select("id", "lev", "z", *[b.alias(n) for b, n in zip(box, ("xmin", "ymin", "xmax", "ymax"), strict=True)])


_DEEPEST = "(select max(d) from generate_series(0, {m}) s(d) where {x0} // (2 ** (16 - d))::bigint = {x1} // (2 ** (16 - d))::bigint and {y0} // (2 ** (16 - d))::bigint = {y1} // (2 ** (16 - d))::bigint)::int"
_CELLS = dict(x0="(xmin // 2)", x1="(xmax // 2)", y0="(ymin // 2)", y1="(ymax // 2)")


@register("meq_depth", f"with {o.windows_cte()} select query_id, {_DEEPEST.format(m=16, **_CELLS)} as lev from windows")
def meq_depth(spark, sf_dir):
    w = Given(spark, sf_dir).windows()
    z1, z2 = (codes.morton_encode(F.floor(F.col(x) / 2), F.floor(F.col(y) / 2)) for x, y in (("xmin", "ymin"), ("xmax", "ymax")))
    return w.select("query_id", codes.common_depth(z1, z2).alias("lev"))


_MBR = "mbr as (select polygon_id, min(least(x1, x2)) as xmin, min(least(y1, y2)) as ymin, max(greatest(x1, x2)) as xmax, max(greatest(y1, y2)) as ymax from edges where not is_hole group by 1)"
_ZBITS = " + ".join(f"(((xmin // 2) // {1 << b}) % 2) * {4**b} + (((ymin // 2) // {1 << b}) % 2) * {2 * 4**b}" for b in range(DEPTH))
_MEQ = f"meq as (select polygon_id, ({_ZBITS}) // (4 ** (16 - lev))::bigint as z, lev from (select *, {_DEEPEST.format(m='{m}', **_CELLS)} as lev from mbr) t)"
ALL = (1, 2, 3, 4)


@register("polygon_mbr", f"with {o.edges_cte(ALL)}, {_MBR} select * from mbr")
def polygon_mbr(spark, sf_dir):
    return dec.polygon_mbr(Given(spark, sf_dir).edges(*ALL))


@register("min_enclosing_quadrant", f"with {o.edges_cte(ALL)}, {_MBR}, {_MEQ.format(m=12)} select * from meq")
def min_enclosing_quadrant(spark, sf_dir):
    return dec.seed_quadrants(Given(spark, sf_dir).edges(*ALL), 12)


@register("code_overlap", f"with {QUADS}, p as (select a.id, a.cx as ax, a.cy as ay, a.lev as al, b.cx as bx, b.cy as byy, b.lev as bl from quads a join quads b on a.v = b.v and a.id < b.id) select id, bl as other_lev, al as lev, count(*)::bigint as n, count(*) filter (ax // (2 ** (16 - least(al, bl)))::bigint = bx // (2 ** (16 - least(al, bl)))::bigint and ay // (2 ** (16 - least(al, bl)))::bigint = byy // (2 ** (16 - least(al, bl)))::bigint)::bigint as n_nested from p group by 1, 2, 3")
def code_overlap(spark, sf_dir):
    q = quads(Given(spark, sf_dir)).select("id", "z", "lev", "v")
    other = q.select(F.col("id").alias("other"), F.col("z").alias("oz"), F.col("lev").alias("other_lev"), "v")
    nested = codes.codes_overlap(F.col("z"), F.col("lev"), F.col("oz"), F.col("other_lev"))
    return q.join(other, "v").where("id < other").groupBy("id", "other_lev", "lev").agg(F.count(F.lit(1)).alias("n"), F.count_if(nested).alias("n_nested"))


@register("quadrant_relation", f"with {o.edges_cte((1, 2))}, {o.cells_cte(6)} select polygon_id, z, 6 as lev, rel from cells")
def quadrant_relation(spark, sf_dir):
    """Every depth-6 quadrant in a polygon's bounds, both kernels (by the number of edges)."""
    e = Given(spark, sf_dir).edges(1, 2)
    w = 1 << (DEPTH + 1 - 6)
    b = dec.polygon_mbr(e)
    for a in "xy":
        b = b.withColumn(f"q{a}", F.explode(F.sequence(F.floor(F.col(f"{a}min") / w), F.floor(F.col(f"{a}max") / w))))
    return dec.classify(b.select("polygon_id", codes.morton_encode(F.col("qx"), F.col("qy")).alias("z"), F.lit(6).alias("lev")), e)


_RAY = "((y1 > py) <> (y2 > py) and ((py - y1) * (x2 - x1) - (px - x1) * (y2 - y1)) * sign(y2 - y1) > 0)"
_PIP = f"pip as (select point_id, p.polygon_id from (select point_id, x as px, y as py, polygon_id from points, mbr where x between xmin and xmax and y between ymin and ymax) p join edges e on p.polygon_id = e.polygon_id group by 1, 2 having sum(case when {_RAY} then 1 else 0 end) % 2 = 1)"


@register("point_in_polygon", f"with {o.edges_cte((3,))}, {o.points_cte()}, {_MBR}, {_PIP} select point_id, polygon_id from pip")
def point_in_polygon(spark, sf_dir):
    e = Given(spark, sf_dir).edges(3)
    return query.point_in_polygon(query.points_in_bounds(model.points(spark, sf_dir), e), e)


@register("ring_validity", f"with {o.vertices_cte(5)}, r as (select polygon_id, 0 as ring_id, count(*) as n_vertices, max(x) - min(x) as dx, max(y) - min(y) as dy from vertices group by 1) select polygon_id, ring_id, n_vertices::bigint as n_vertices, case when n_vertices < 3 then 'few vertices' when dx = 0 or dy = 0 then 'no extent' end as problem from r")
def ring_validity(spark, sf_dir):
    v = model.spark_sql(spark, sf_dir, model.vertices_sql(5))
    return formats.validate_rings(v.select("polygon_id", F.lit(0).alias("ring_id"), F.lit(False).alias("is_hole"), "x", "y"))


# --- primitives


def _bucketed(q: DataFrame) -> list:
    return [F.col("lev"), primitives.z_bucket(F.col("z"), F.col("lev"))]


@register("prim_exclusive_scan", f"with {QUADS} select id, (coalesce(sum(v) over (order by lev, z, id rows between unbounded preceding and 1 preceding), 0))::bigint as before from quads")
def prim_exclusive_scan(spark, sf_dir):
    q = quads(Given(spark, sf_dir))
    return primitives.exclusive_scan(q, F.col("v"), "before", ["lev", "z", "id"], _bucketed(q)).select("id", "before")


@register("prim_max_scan", f"with {QUADS} select id, max(v) over (order by lev, z, id rows between unbounded preceding and current row) as top from quads")
def prim_max_scan(spark, sf_dir):
    q = quads(Given(spark, sf_dir))
    return primitives.max_scan(q, "v", "top", ["lev", "z", "id"], _bucketed(q)).select("id", "top")


@register("prim_scatter_gather", "with s as (select o_orderkey * 2 as pos, o_custkey as value from orders), n as (select count(*) * 2 as n from orders), w as (select generate_series as pos from generate_series(0, (select n - 1 from n))), t as (select w.pos, s.value from w left join s on w.pos = s.pos) select o_orderkey as id, t.pos, t.value from orders join t on t.pos = o_orderkey + o_orderkey % 2")
def prim_scatter_gather(spark, sf_dir):
    """Values go to even positions; every order reads one position, so some read a gap."""
    orders = Given(spark, sf_dir).table("orders")
    target = primitives.scatter(orders.select((F.col("o_orderkey") * 2).alias("pos"), F.col("o_custkey").alias("value")), orders.count() * 2)
    wanted = orders.select(F.col("o_orderkey").alias("id"), (F.col("o_orderkey") + F.col("o_orderkey") % 2).alias("pos"))
    return primitives.gather(wanted, target).select("id", "pos", "value")


@register("prim_stable_sort", f"with {QUADS} select id, lev, row_number() over (order by lev, id) - 1 as pos from quads")
def prim_stable_sort(spark, sf_dir):
    """Quadrants in the order of their depth, ties as they were; positions come from the two-tier scan."""
    q = primitives.stable_sort(quads(Given(spark, sf_dir)).select("id", "lev"), "lev", "id")
    return primitives.exclusive_scan(q, F.lit(1), "pos", ["lev", "id"], [F.col("lev"), F.floor(F.col("id") / 4096)]).select("id", "lev", "pos")


@register("prim_reduce_by_key", f"with {QUADS} select lev, z, count(*)::bigint as n, min(id) as first, sum(v)::bigint as total from quads group by 1, 2")
def prim_reduce_by_key(spark, sf_dir):
    return primitives.reduce_by_key(quads(Given(spark, sf_dir)), ["lev", "z"], n=F.count(F.lit(1)), first=F.min("id"), total=F.sum("v"))


@register("prim_partition", f"with {QUADS} select id, lev >= 8 as live from quads")
def prim_partition(spark, sf_dir):
    live, done = primitives.partition_by(quads(Given(spark, sf_dir)), F.col("lev") >= 8)
    return live.select("id", F.lit(True).alias("live")).unionByName(done.select("id", F.lit(False).alias("live")))


@register("prim_expand", f"with {QUADS} select id, (z + k)::bigint as pos from quads, generate_series(0, 16) s(k) where k < lev")
def prim_expand(spark, sf_dir):
    return primitives.expand(quads(Given(spark, sf_dir)), "z", "lev").select("id", "pos")


@register("quadrant_split", f"with {QUADS} select id, (z * 4 + c)::bigint as z, (lev + 1)::int as lev from quads, generate_series(0, 3) s(c)")
def quadrant_split(spark, sf_dir):
    return dec.split(quads(Given(spark, sf_dir)).select("id", "z", "lev"))


# --- decomposition


def _cover_sql(groups: tuple[int, ...], depth: int, holes: bool = True) -> str:
    return f"with {o.cover_of(groups, depth, holes)} select polygon_id, z, lev, rel from cover"


for _g, _d in DEPTHS.items():

    @register(f"decompose_g{_g}", _cover_sql((_g,), _d))
    def _decompose(spark, sf_dir, g=_g, d=_d):
        return Given(spark, sf_dir).cover((g,), d)


@register("decompose_join_kernel", _cover_sql((1,), 7))
def decompose_join_kernel(spark, sf_dir):
    return dec.decompose(Given(spark, sf_dir).edges(1), 7, kernel="join")


@register("decompose_array_kernel", _cover_sql((1,), 7))
def decompose_array_kernel(spark, sf_dir):
    return dec.decompose(Given(spark, sf_dir).edges(1), 7, kernel="array")


@register("decompose_capped", _cover_sql((1,), 7))
def decompose_capped(spark, sf_dir):
    return dec.decompose(Given(spark, sf_dir).edges(1), 7, frontier_cap=800)


@register("decompose_resume", _cover_sql((1,), 7))
def decompose_resume(spark, sf_dir):
    g = Given(spark, sf_dir)
    return dec.resume(g.cover((1,), 5), g.edges(1), 5, 7)


@register("decompose_noholes", _cover_sql((1,), 7, False))
def decompose_noholes(spark, sf_dir):
    return dec.decompose(Given(spark, sf_dir).edges(1, holes=False), 7)


@register("decompose_recursive", _cover_sql((1,), 6))
def decompose_recursive(spark, sf_dir):
    return dec.decompose_recursive(Given(spark, sf_dir).edges(1), 6)


@register("decompose_fanout16", _cover_sql((1,), 7))
def decompose_fanout16(spark, sf_dir):
    return dec.merge_siblings(dec.decompose(Given(spark, sf_dir).edges(1), 7, split_levels=2))


@register("decompose_fanout64", _cover_sql((1,), 7))
def decompose_fanout64(spark, sf_dir):
    return dec.merge_siblings(dec.decompose(Given(spark, sf_dir).edges(1), 7, split_levels=3))


@register("decompose_holes", f"with {o.edges_cte((2, 3))}, {o.cells_cte(7)} select polygon_id, rel, count(*)::bigint as n_cells from cells where rel <> 'A' group by 1, 2")
def decompose_holes(spark, sf_dir):
    """Cells by relation of polygons with holes, outside-in-a-hole kept."""
    out = dec.decompose(Given(spark, sf_dir).edges(2, 3), 7, keep_outside=True)
    return dec.cells_of(out.where("rel <> 'A'"), 7).groupBy("polygon_id", "rel").agg(F.count(F.lit(1)).alias("n_cells"))


@register("tiling_area", f"with {o.edges_cte((1, 2))}, {_MBR}, {_MEQ.format(m=7)} select polygon_id, (4 ** (17 - lev))::bigint as area from meq")
def tiling_area(spark, sf_dir):
    """With outside quadrants kept, a polygon's leaves tile its enclosing quadrant."""
    out = dec.decompose(Given(spark, sf_dir).edges(1, 2), 7, keep_outside=True)
    return out.groupBy("polygon_id").agg(F.sum(measures.quadrant_area(F.col("lev"))).alias("area"))


_SWEEP = (5, 6, 7, 8)
#: All groups, and the depth limits of the growth figures.
ALL_GROUPS, ALL_DEPTHS = (1, 2, 3, 4), (7, 8, 9, 10)


def _sweep_sql(groups: tuple[int, ...], select: str, depths: tuple[int, ...] = _SWEEP) -> str:
    ctes = ", ".join(", ".join((o.cells_cte(d, name=f"c{d}"), o.cover_cte(d, f"c{d}", f"v{d}"))) for d in depths)
    union = " union all ".join(f"select {d} as max_depth, polygon_id, z, lev, rel from v{d}" for d in depths)
    return f"with {o.edges_cte(groups)}, {ctes}, sweep as ({union}) {select}"


def _sweep(g: Given, groups: tuple[int, ...], depths: tuple[int, ...] = _SWEEP) -> DataFrame:
    out = None
    for d in depths:
        rows = g.cover(groups, d).withColumn("max_depth", F.lit(d))
        out = rows if out is None else out.unionByName(rows)
    return out


@register("decompose_lev_sweep", _sweep_sql((1,), "select max_depth, lev, rel, count(*)::bigint as n from sweep group by 1, 2, 3"))
def decompose_lev_sweep(spark, sf_dir):
    return _sweep(Given(spark, sf_dir), (1,)).groupBy("max_depth", "lev", "rel").agg(F.count(F.lit(1)).alias("n"))


@register("quadrant_counts", _sweep_sql((1, 2), "select max_depth, (polygon_id // 10000000)::int as grp, count(*)::bigint as n from sweep group by 1, 2"))
def quadrant_counts(spark, sf_dir):
    """Quadrants generated for depth limits 5 to 8 in groups 1 and 2, as far as the oracle goes."""
    return _counts(_sweep(Given(spark, sf_dir), (1, 2)))


def _counts(sweep: DataFrame) -> DataFrame:
    return sweep.groupBy("max_depth", F.expr("cast(polygon_id div 10000000 as int)").alias("grp")).agg(F.count(F.lit(1)).alias("n"))


@register("quadrant_counts_all", _sweep_sql(ALL_GROUPS, "select max_depth, (polygon_id // 10000000)::int as grp, count(*)::bigint as n from sweep group by 1, 2", ALL_DEPTHS))
def quadrant_counts_all(spark, sf_dir):
    """Quadrants generated for depth limits 7 to 10 in all four groups."""
    return _counts(_sweep(Given(spark, sf_dir), ALL_GROUPS, ALL_DEPTHS))


@register("growth_ratio", _sweep_sql((1,), ", s as (select max_depth, count(*) as n from sweep group by 1) select max_depth, n::bigint as n, (n * 1000 // lag(n) over (order by max_depth))::bigint as per_mille from s").replace(") , s as", "), s as"))
def growth_ratio(spark, sf_dir):
    return measures.growth_ratio(_sweep(Given(spark, sf_dir), (1,)).groupBy("max_depth").agg(F.count(F.lit(1)).alias("n")))


_LIVE = "live as (select distinct c.polygon_id, d::int as lev, c.z // (4 ** ({D} - d))::bigint as z from cells c join meq m on c.polygon_id = m.polygon_id, generate_series(0, {D} - 1) s(d) where c.rel in ('C', 'E') and d >= m.lev)"


def _live_sql(groups: tuple[int, ...], depth: int, select: str) -> str:
    return f"with {o.edges_cte(groups)}, {o.cells_cte(depth)}, {_MBR}, {_MEQ.format(m=depth)}, {_LIVE.format(D=depth)} {select}"


@register("tests_per_level", _live_sql((1, 2), 7, "select (polygon_id // 10000000)::int as grp, (lev + 1)::int as lev, (4 * count(*))::bigint as n_tests from live group by 1, 2"))
def tests_per_level(spark, sf_dir):
    """Quadrants tested at each level: four for each undecided one above."""
    seen = []
    dec.decompose(Given(spark, sf_dir).edges(1, 2), 7, observe=lambda _, t: seen.append(t))
    out = seen[0]
    for t in seen[1:]:
        out = out.unionByName(t)
    return out.groupBy(F.expr("cast(polygon_id div 10000000 as int)").alias("grp"), "lev").agg(F.count(F.lit(1)).alias("n_tests"))


_FAN = " union all ".join(f"select {4**s} as fanout, (sum((4 ** least({s}, 7 - l.lev))::bigint))::bigint as n_tests from live l join meq m on l.polygon_id = m.polygon_id where (l.lev - m.lev) % {s} = 0" for s in (1, 2, 3))


@register("fanout_tests", _live_sql((1,), 7, _FAN))
def fanout_tests(spark, sf_dir):
    """Tests for fan-outs 4, 16 and 64: larger fan-outs test more boxes along the border."""
    e, rows = Given(spark, sf_dir).edges(1), None
    for levels in (1, 2, 3):
        seen = []
        dec.decompose(e, 7, split_levels=levels, observe=lambda _, t, seen=seen: seen.append(t))
        tested = seen[0]
        for t in seen[1:]:
            tested = tested.unionByName(t)
        row = tested.agg(F.count(F.lit(1)).alias("n_tests")).select(F.lit(4**levels).alias("fanout"), "n_tests")
        rows = row if rows is None else rows.unionByName(row)
    return rows


def window_edges(windows: DataFrame) -> DataFrame:
    """A window as the polygon of its four sides."""
    e = windows.withColumn("e", F.explode(F.array(*map(F.lit, range(4)))))
    return e.select(F.col("query_id").alias("polygon_id"), F.lit(0).alias("ring_id"), F.lit(False).alias("is_hole"), F.col("e").cast("long").alias("edge_no"), *[F.expr(x).alias(n) for x, n in (("if(e in (0, 3), xmin, xmax)", "x1"), ("if(e in (0, 1), ymin, ymax)", "y1"), ("if(e in (0, 1), xmax, xmin)", "x2"), ("if(e in (1, 2), ymax, ymin)", "y2"))])


@register("window_cover", f"with {o.windows_cte()}, {o.window_cover(7)} select query_id, z, lev, rel from cover")
def window_cover(spark, sf_dir):
    return dec.decompose(written(window_edges(Given(spark, sf_dir).windows()), "windows"), 7).withColumnRenamed("polygon_id", "query_id")


@register("raster_cover", _cover_sql((1,), 7))
def raster_cover(spark, sf_dir):
    return baselines.raster_cover(Given(spark, sf_dir).edges(1), 7)


@register("stack_cover", _cover_sql((1,), 6))
def stack_cover(spark, sf_dir):
    return baselines.stack_cover(Given(spark, sf_dir).edges(1), 6).select("polygon_id", "z", "lev", "rel")


@register("stack64_cover", _cover_sql((1,), 6))
def stack64_cover(spark, sf_dir):
    out = written(baselines.stack_cover(Given(spark, sf_dir).edges(1), 6, fanout=64, capacity=64), "stack64")
    return dec.merge_siblings(out.select("polygon_id", "z", "lev", "rel"))


# --- tree

_TREE = f"{o.cover_of((1,), TREE_DEPTH)}, {o.tree_cte()}"
_NODE = "pos::bigint as pos, lev, z, first_child::bigint as first_child, n_children::bigint as n_children, first_id::bigint as first_id, n_ids::bigint as n_ids"


@register("tree_unique", f"with {_TREE} select lev, z, np::bigint as np from uq")
def tree_unique(spark, sf_dir):
    return tree.unique_quadrants(Given(spark, sf_dir).cover((1,), TREE_DEPTH))


@register("tree_fp", f"with {_TREE} select lev, z, np::bigint as np, (sum(np) over (order by lev, z) - np)::bigint as fp from uq")
def tree_fp(spark, sf_dir):
    return tree.id_offsets(tree.unique_quadrants(Given(spark, sf_dir).cover((1,), TREE_DEPTH)))


@register("tree_ids", f"with {_TREE} select (row_number() over (order by lev, z, polygon_id) - 1)::bigint as pos, polygon_id, rel from cover")
def tree_ids(spark, sf_dir):
    return Given(spark, sf_dir).tree().ids


@register("tree_levels", f"with {_TREE} select lev, n_nodes::bigint as n_nodes, start_pos::bigint as start_pos from starts")
def tree_levels(spark, sf_dir):
    return Given(spark, sf_dir).tree().levels


@register("tree_nodes", f"with {_TREE} select {_NODE} from nodes")
def tree_nodes(spark, sf_dir):
    """The flagship: polygons, decomposition, shared quadtree."""
    return Given(spark, sf_dir).tree().nodes


@register("tree_loop", f"with {_TREE} select {_NODE} from nodes")
def tree_loop(spark, sf_dir):
    return tree.build_tree(Given(spark, sf_dir).cover((1,), TREE_DEPTH), method="loop").nodes


@register("tree_via", f"with {_TREE} select lev, z from nodes where n_ids < 0")
def tree_via(spark, sf_dir):
    return Given(spark, sf_dir).tree().nodes.where("n_ids < 0").select("lev", "z")


@register("tree_layout", f"with {_TREE}, s as (select lev, sum(count(*)) over (order by lev desc) - count(*) as start_pos from nodes group by 1) select (s.start_pos + n.pos - min(n.pos) over (partition by n.lev))::bigint as pos, n.lev, n.z, (case when n_children = 0 then -1 else (select start_pos from s p where p.lev = n.lev + 1) + sum(n_children) over (partition by n.lev order by n.z) - n_children end)::bigint as first_child, n_children::bigint as n_children, first_id::bigint as first_id, n_ids::bigint as n_ids from nodes n join s on n.lev = s.lev")
def tree_layout(spark, sf_dir):
    return tree.build_tree(Given(spark, sf_dir).cover((1,), TREE_DEPTH), layout="leaf_first").nodes


@register("tree_plain", f"with {_TREE} select pos::bigint as pos, lev, z, first_child::bigint as first_child, n_children::bigint as n_children from nodes")
def tree_plain(spark, sf_dir):
    return tree.build_tree(Given(spark, sf_dir).cover((1,), TREE_DEPTH), with_ids=False).nodes


@register("tree_single_polygon", f"with {o.edges_cte((4,))}, {o.cells_cte(6)}, {o.cover_cte(6, name='every')}, cover as (select * from every where polygon_id = 40000001), {o.tree_cte()} select {_NODE} from nodes")
def tree_single_polygon(spark, sf_dir):
    """A tree of one polygon: no inner node carries an id."""
    return tree.build_tree(Given(spark, sf_dir).cover((4,), 6).where("polygon_id = 40000001")).nodes


@register("tree_stats", f"with {_TREE} select count(*)::bigint as n_nodes, count(*) filter (n_ids < 0)::bigint as n_via, count(*) filter (n_ids > 0)::bigint as n_with_ids, (sum(n_ids) filter (n_ids > 0))::bigint as n_ids, max(lev) as depth from nodes")
def tree_stats(spark, sf_dir):
    return measures.tree_stats(Given(spark, sf_dir).tree())


_LAYERS = o.layers_cte(1)
_PUSH = """inner_ as (select lev, z from nodes where n_children > 0),
leaf as (select lev, z from nodes where n_children = 0 union select i.lev + 1, i.z * 4 + c from inner_ i, generate_series(0, 3) s(c) where not exists (select 1 from nodes n where n.lev = i.lev + 1 and n.z = i.z * 4 + c)),
pushed as (select l.lev, l.z, sum(greatest(n.n_ids, 0)) as np from leaf l, generate_series(0, 16) s(d) join nodes n on n.lev = d where d <= l.lev and n.z = l.z // (4 ** (l.lev - d))::bigint group by 1, 2),
layered as (select layer_id, d as lev, z // (4 ** (lev - d))::bigint as z, sum(case when d = lev then 1 else 0 end) as np from cover join layers on cover.polygon_id = layers.polygon_id, generate_series(0, 16) s(d) where d <= lev group by 1, 2, 3)"""


@register("storage_compare", f"with {_TREE}, {_LAYERS}, {_PUSH} select 'shared' as name, count(*)::bigint as n_nodes, sum(greatest(n_ids, 0))::bigint as n_ids from nodes union all select 'pushed_down', (select count(*) from inner_) + count(*) filter (np > 0), sum(np)::bigint from pushed union all select 'per_layer', count(*), sum(np)::bigint from layered")
def storage_compare(spark, sf_dir):
    """Nodes and ids of the shared tree, of one tree with ids at leaves only, and of a tree for each layer."""
    g = Given(spark, sf_dir)
    cover, layers = g.cover((1,), TREE_DEPTH), model.spark_sql(spark, sf_dir, model.layers_sql(1))

    def row(name: str, df: DataFrame, ids: str) -> DataFrame:
        return df.agg(F.count(F.lit(1)).alias("n_nodes"), F.sum(F.expr(ids)).cast("long").alias("n_ids")).select(F.lit(name).alias("name"), "*")

    return row("shared", g.tree().nodes, "greatest(n_ids, 0)").unionByName(row("pushed_down", tree.tree_pushdown(cover), "np")).unionByName(row("per_layer", tree.tree_per_layer(cover, layers), "np"))


def _mix(seed: int, div: str = "") -> str:
    return f"(((((polygon_id % 1000003) * 7919 + (z % 1000003) * 104729 + lev * 1299709 + {seed} * 15485863) % 2147483647) * 48271) % 2147483647)"


def quadrant_sample(cover: DataFrame, n: int, seed: int) -> DataFrame:
    """The first n quadrants in the order of a mixed hash: the same in any engine."""
    return cover.withColumn("__m", F.expr(_mix(seed))).orderBy("__m", "polygon_id", "lev", "z").limit(n).drop("__m")


def _samples_sql(groups: tuple[int, ...], samples: list[tuple[int, int]]) -> str:
    taken = ", ".join(f"s{k}_{p} as (select * from cover order by {_mix(k)}, polygon_id, lev, z limit {1 << p})" for k, p in samples)
    counted = " union all ".join(f"select {k} as seed, {1 << p} as n_quadrants, count(*)::bigint as n_nodes from (select distinct d, z // (4 ** (lev - d))::bigint from s{k}_{p}, generate_series(0, 16) g(d) where d <= lev) t" for k, p in samples)
    return f"with {o.cover_of(groups, TREE_DEPTH)}, {taken} {counted}"


_SAMPLES = list(enumerate((10, 11, 12, 13)))
_ALL_SAMPLES = [(seed, p) for p in range(10, 15) for seed in range(4)]


@register("tree_sample_build", _samples_sql((1, 2), _SAMPLES))
def tree_sample_build(spark, sf_dir):
    """Trees of sampled quadrants of groups 1 and 2: four sizes, each with a seed of its own, as far as the oracle goes."""
    return _sampled(Given(spark, sf_dir).cover((1, 2), TREE_DEPTH), _SAMPLES)


def _sampled(cover: DataFrame, samples: list[tuple[int, int]]) -> DataFrame:
    """n_nodes of the tree of each sample: (seed, power of two)."""
    out = None
    for seed, p in samples:
        t = tree.build_tree(written(quadrant_sample(cover, 1 << p, seed), "sample"))
        row = t.nodes.agg(F.count(F.lit(1)).alias("n_nodes")).select(F.lit(seed).alias("seed"), F.lit(1 << p).alias("n_quadrants"), "n_nodes")
        out = row if out is None else out.unionByName(row)
    return out


@register("tree_sample_build_all", _samples_sql(ALL_GROUPS, _ALL_SAMPLES))
def tree_sample_build_all(spark, sf_dir):
    """Trees of sampled quadrants of all four groups: four seeds for each size from 2^10 to 2^14."""
    return _sampled(Given(spark, sf_dir).cover(ALL_GROUPS, TREE_DEPTH), _ALL_SAMPLES)
