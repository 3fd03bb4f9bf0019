"""Polygons, windows and points derived from the given tables.

The derivations are SQL text that both Spark and another engine can run (``{div}`` stands for integer division, table
names for the tables), so an oracle works on the same polygons. All numbers are integers: vertices and windows at odd
lattice units, quadrant borders at even ones.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadindex.session import once, table

#: Depth of the finest grid; the domain has 2 ** (DEPTH + 1) units on each axis.
DEPTH = 16
UNITS = 1 << (DEPTH + 1)

#: Fixed values of the polygon recipe: join path, key, radius in cells, by group.
_FROM = {
    1: "lineitem",
    2: "lineitem",
    3: "lineitem join supplier on l_suppkey = s_suppkey",
    4: "lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey",
    5: "lineitem join orders on l_orderkey = o_orderkey",
}
_KEY = {1: "l_partkey", 2: "l_suppkey", 3: "s_nationkey", 4: "n_regionkey", 5: "o_custkey"}
_RADIUS = {1: "512 + 32 * (k % 50)", 2: "2048 + 64 * (k % 64)", 3: "4096 + 256 * (k % 25)", 4: "12288 + 1024 * (k % 5)", 5: "256 + 0 * k"}
TABLES = ("lineitem", "orders", "supplier", "nation", "part", "customer", "events", "embeddings")


def vertices_sql(g: int) -> str:
    """polygon_id, k, i, n, cx, cy, rad, x, y: outer ring vertices in order of i."""
    key = f"cast({_KEY[g]} as bigint)"
    return f"""select cast({g} * 10000000 + k as bigint) as polygon_id, k, i, n, cx, cy, rad,
        2 * ((cx * rad + reach * dx) {{div}} rad) + 1 as x, 2 * ((cy * rad + reach * dy) {{div}} rad) + 1 as y
      from (select k, i, n, cx, cy, rad, rad {{div}} 2 + lobe + jitter as reach,
          case f when 0 then rad - s when 1 then 0 - s when 2 then s - rad else s end as dx,
          case f when 0 then s when 1 then rad - s when 2 then 0 - s else s - rad end as dy
        from (select k, i, n, cx, cy, rad, t {{div}} rad as f, t % rad as s,
            least(t % (rad {{div}} 2), rad {{div}} 2 - t % (rad {{div}} 2)) as lobe, least(rad {{div}} 4, (q * 4 * rad) {{div}} (50 * n)) as jitter
          from (select k, i, n, q, rad, (4 * rad * i) {{div}} n as t,
              rad + (k * 2654435761 + 12345 * {g}) % (65536 - 2 * rad) as cx, rad + (k * 2246822519 + 54321 * {g}) % (65536 - 2 * rad) as cy
            from (select k, i, n, q, {_RADIUS[g]} as rad
              from (select {key} as k, cast(l_quantity as bigint) as q,
                  cast(row_number() over (partition by {key} order by l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) - 1 as bigint) as i,
                  cast(count(*) over (partition by {key}) as bigint) as n
                from {_FROM[g]}) a) b) c) d) e"""


def edges_sql(g: int, holes: bool = True) -> str:
    """polygon_id, ring_id, is_hole, edge_no, x1, y1, x2, y2; zero-length edges and rings of under 3 vertices are left out."""
    v = vertices_sql(g)
    outer = f"""select polygon_id, 0 as ring_id, false as is_hole, i as edge_no, x as x1, y as y1,
        coalesce(lead(x) over (partition by polygon_id order by i), first_value(x) over (partition by polygon_id order by i)) as x2,
        coalesce(lead(y) over (partition by polygon_id order by i), first_value(y) over (partition by polygon_id order by i)) as y2
      from ({v}) v where n >= 3"""
    inner = f"""select polygon_id, j + 1 as ring_id, true as is_hole, cast(e as bigint) as edge_no,
        2 * (hx + r * a) + 1 as x1, 2 * (hy + r * b) + 1 as y1, 2 * (hx + r * c) + 1 as x2, 2 * (hy + r * d) + 1 as y2
      from (select polygon_id, j, cx + sx * (rad {{div}} 8) as hx, cy + sy * (rad {{div}} 8) as hy, rad {{div}} 16 as r
        from ({v}) p cross join (select 0 as j, 1 as sx, 1 as sy union all select 1, -1, 1 union all select 2, -1, -1) h where i = 0 and n >= 3 and j < k % 4) q
      cross join (select 0 as e, 1 as a, 0 as b, 0 as c, 1 as d union all select 1, 0, 1, -1, 0 union all select 2, -1, 0, 0, -1 union all select 3, 0, -1, 1, 0) s"""
    return f"select * from ({outer}{' union all ' + inner if holes else ''}) u where x1 <> x2 or y1 <> y2"


def windows_sql(n: int | None = None) -> str:
    """query_id, xmin, ymin, xmax, ymax: one window for each order (the first n by key), closed, clamped to the domain."""
    first = f" order by o_orderkey limit {n}" if n else ""
    return f"""select query_id, greatest(2 * (cx - hw) + 1, 1) as xmin, greatest(2 * (cy - hh) + 1, 1) as ymin, least(2 * (cx + hw) + 1, {UNITS - 1}) as xmax, least(2 * (cy + hh) + 1, {UNITS - 1}) as ymax
      from (select o_orderkey as query_id, (o_orderkey * 2654435761 + 777) % 65536 as cx, (o_orderkey * 2246822519 + 999) % 65536 as cy,
          1 + (o_custkey * 40503 + o_orderkey) % 2048 as hw, 1 + (o_custkey * 30011 + 3 * o_orderkey) % 2048 as hh from orders{first}) w"""


def points_sql() -> str:
    """point_id, ts, user_id, x, y: one point for each event."""
    return """select event_id as point_id, ts, user_id, 2 * ((event_id * 2654435761 + user_id * 40503) % 65536) + 1 as x, 2 * ((event_id * 2246822519 + user_id * 30011) % 65536) + 1 as y from events"""


def layers_sql(g: int) -> str:
    """polygon_id, layer_id."""
    from_, layer = {
        1: ("part", ("p_partkey", "p_brand")),
        2: ("supplier", ("s_suppkey", "cast(s_nationkey as varchar(12))")),
        3: ("nation", ("n_nationkey", "cast(n_regionkey as varchar(12))")),
        4: ("region", ("r_regionkey", "'all'")),
    }[g]
    return f"select cast({g} * 10000000 + {layer[0]} as bigint) as polygon_id, {layer[1]} as layer_id from {from_}"


def spark_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """Runs derivation text on the tables of a directory."""
    import re

    text = sql.replace("{div}", "div").replace("varchar(12)", "string")
    names = {t for t in (*TABLES, "region", "documents", "labels", "pages") if re.search(rf"\b{t}\b", text)}
    for t in names:
        text = re.sub(rf"\b{t}\b", f"{{{t}}}", text)
    return spark.sql(text, **{t: table(spark, sf_dir, t) for t in names})


def edges(spark: SparkSession, sf_dir: str, groups: tuple[int, ...] = (1,), holes: bool = True) -> DataFrame:
    """Edges of the groups' polygons, derived once."""
    sql = " union all ".join(f"select * from ({edges_sql(g, holes)}) g{g}" for g in groups)
    return once(spark, sf_dir, ("edges", *groups, holes), lambda: spark_sql(spark, sf_dir, sql))


def windows(spark: SparkSession, sf_dir: str, n: int | None = None) -> DataFrame:
    return spark_sql(spark, sf_dir, windows_sql(n))


def points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark_sql(spark, sf_dir, points_sql())


def snap_to_lattice(x, y, extent: tuple[float, float, float, float], h: int = DEPTH) -> tuple:
    """Doubles to the odd units of their cells; the only lossy step for real coordinates."""
    x0, y0, x1, y1 = extent
    cells = 1 << h

    def snap(v, lo, hi):
        c = F.floor((v.cast("double") - F.lit(lo)) / F.lit(hi - lo) * cells).cast("long")
        return F.greatest(F.least(c, F.lit(cells - 1).cast("long")), F.lit(0).cast("long")) * 2 + 1

    return snap(x, x0, x1), snap(y, y0, y1)


def vector_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points from the first two components of the embeddings."""
    t = table(spark, sf_dir, "embeddings")
    x, y = snap_to_lattice(t["embedding"][0], t["embedding"][1], (-1.0, -1.0, 1.0, 1.0))
    return t.select(F.col("vec_id").alias("point_id"), x.alias("x"), y.alias("y"))
