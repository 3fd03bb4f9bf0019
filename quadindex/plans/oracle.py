"""Oracle SQL for another engine (DuckDB): independent routes to the same rows, as common table expressions."""

from __future__ import annotations

from quadindex.sources.model import DEPTH, edges_sql, layers_sql, points_sql, vertices_sql, windows_sql


def duck(sql: str) -> str:
    return sql.replace("{div}", "//")


def edges_cte(groups: tuple[int, ...], holes: bool = True) -> str:
    return "edges as (" + " union all ".join(f"select * from ({duck(edges_sql(k, holes))}) g{k}" for k in groups) + ")"


def cells_cte(depth: int, source: str = "edges", name: str = "cells") -> str:
    """Every cell of the finest depth in each polygon's bounds, tested on its own: (polygon_id, qx, qy, z, rel). An edge is
    only tried on the cells of its own bounds, a ray only on the edges whose heights it passes."""
    w = 1 << (DEPTH + 1 - depth)
    sides = [f"((x2 - x1) * ({y} - y1) - (y2 - y1) * ({x} - x1))" for x in ("ox", f"(ox + {w})") for y in ("oy", f"(oy + {w})")]
    touch = f"(least(x1, x2) <= ox + {w} and greatest(x1, x2) >= ox and least(y1, y2) <= oy + {w} and greatest(y1, y2) >= oy and least({', '.join(sides)}) <= 0 and greatest({', '.join(sides)}) >= 0)"
    ray = "((y1 > oy) <> (y2 > oy) and ((oy - y1) * (x2 - x1) - (ox - x1) * (y2 - y1)) * sign(y2 - y1) > 0)"
    z = " + ".join(f"((qx // {1 << b}) % 2) * {4**b} + ((qy // {1 << b}) % 2) * {2 * 4**b}" for b in range(depth))
    return f"""{name}_box as (select polygon_id, min(least(x1, x2)) // {w} as x0, max(greatest(x1, x2)) // {w} as xe, min(least(y1, y2)) // {w} as y0, max(greatest(y1, y2)) // {w} as ye from {source} where not is_hole group by 1),
{name}_hole as (select polygon_id, ring_id, min(least(x1, x2)) as hx1, min(least(y1, y2)) as hy1, max(greatest(x1, x2)) as hx2, max(greatest(y1, y2)) as hy2 from {source} where is_hole group by 1, 2),
{name}_e as (select e.*, hx1, hy1, hx2, hy2 from {source} e left join {name}_hole h on e.polygon_id = h.polygon_id and e.ring_id = h.ring_id),
{name}_q as (select polygon_id, qx, qy, qx * {w} as ox, qy * {w} as oy from (select polygon_id, qx, unnest(generate_series(y0, ye)) as qy from (select *, unnest(generate_series(x0, xe)) as qx from {name}_box) t) u),
{name}_c as (select *, qx * {w} as ox, qy * {w} as oy from (select *, unnest(generate_series(least(y1, y2) // {w} - 1, greatest(y1, y2) // {w} + 1)) as qy from (select *, unnest(generate_series(least(x1, x2) // {w} - 1, greatest(x1, x2) // {w} + 1)) as qx from {name}_e) t) u),
{name}_t as (select polygon_id, qx, qy, bool_or(not coalesce(is_hole and hx1 > ox and hy1 > oy and hx2 < ox + {w} and hy2 < oy + {w}, false)) as border, true as any_touch from {name}_c where {touch} group by 1, 2, 3),
{name}_s as (select polygon_id, is_hole, x1, y1, x2, y2, unnest(generate_series(least(y1, y2) // {w}, greatest(y1, y2) // {w})) as qy from {name}_e),
{name}_r as (select q.polygon_id, q.qx, q.qy, sum(case when not is_hole then 1 else 0 end) % 2 as outer_in, sum(case when is_hole then 1 else 0 end) % 2 as hole_in from {name}_q q join {name}_s e on q.polygon_id = e.polygon_id and q.qy = e.qy where {ray} group by 1, 2, 3),
{name} as (select q.polygon_id, q.qx, q.qy, ({z.replace('qx', 'q.qx').replace('qy', 'q.qy') or '0'})::bigint as z, case when border then 'C' when any_touch then 'E' when coalesce(outer_in, 0) = 0 then 'A' when hole_in = 1 then 'H' else 'B' end as rel
  from {name}_q q left join {name}_t t on q.polygon_id = t.polygon_id and q.qx = t.qx and q.qy = t.qy left join {name}_r r on q.polygon_id = r.polygon_id and q.qx = r.qx and q.qy = r.qy)"""


def window_cover(depth: int) -> str:
    """The cover of each window from bounds alone: quadrants strictly inside whose parents aren't, and the finest cells that
    meet the window without being inside."""
    w = f"(1 << ({DEPTH + 1} - l))"

    def inside(x: str, y: str, w: str) -> str:
        return f"({x} * {w} > xmin and ({x} + 1) * {w} < xmax and {y} * {w} > ymin and ({y} + 1) * {w} < ymax)"

    z = " + ".join(f"((qx // {1 << b}) % 2) * {4**b} + ((qy // {1 << b}) % 2) * {2 * 4**b}" for b in range(depth))
    return f"""w as (select *, unnest(generate_series(0, {depth})) as l from windows),
wx as (select *, unnest(generate_series(xmin // {w}, xmax // {w})) as qx from w),
wq as (select *, unnest(generate_series(ymin // {w}, ymax // {w})) as qy from wx),
wi as (select *, {inside('qx', 'qy', w)} as own, {inside('(qx // 2)', '(qy // 2)', f'(2 * {w})')} as up from wq),
cover as (select query_id, ({z})::bigint as z, l::int as lev, case when own then 'B' else 'C' end as rel from wi where own and not up or l = {depth} and not own)"""


def cover_cte(depth: int, cells: str = "cells", name: str = "cover") -> str:
    """Merging equal siblings upward: the maximal blocks of inside cells, and the border cells."""
    levels = f"generate_series(0, {depth})"
    return f"""{name}_full as (select polygon_id, lev, z // (4 ** ({depth} - lev))::bigint as z from {cells}, {levels} l(lev) where rel = 'B' group by 1, 2, 3 having count(*) = (4 ** ({depth} - lev))::bigint),
{name} as (select f.polygon_id, f.z, f.lev::int as lev, 'B' as rel from {name}_full f where not exists (select 1 from {name}_full u where u.polygon_id = f.polygon_id and u.lev = f.lev - 1 and u.z = f.z // 4)
  union all select polygon_id, z, {depth} as lev, rel from {cells} where rel in ('C', 'E'))"""


def cover_of(groups: tuple[int, ...], depth: int, holes: bool = True) -> str:
    return ", ".join((edges_cte(groups, holes), cells_cte(depth), cover_cte(depth)))


def tree_cte(cover: str = "cover") -> str:
    """nodes (pos, lev, z, first_child, n_children, first_id, n_ids), root first, from ancestors and windows."""
    return f"""uq as (select lev, z, count(*) as np from {cover} group by 1, 2),
anc as (select distinct d::int as lev, z // (4 ** (lev - d))::bigint as z from uq, generate_series(0, lev) t(d)),
kids as (select lev - 1 as lev, z // 4 as z, count(*) as nc from anc where lev > 0 group by 1, 2),
nodes0 as (select a.lev, a.z, u.np, coalesce(k.nc, 0) as nc, row_number() over (order by a.lev, a.z) - 1 as pos from anc a left join uq u on a.lev = u.lev and a.z = u.z left join kids k on a.lev = k.lev and a.z = k.z),
starts as (select lev, count(*) as n_nodes, sum(count(*)) over (order by lev) - count(*) as start_pos from anc group by lev),
nodes as (select pos, n.lev, n.z, case when nc = 0 then -1 else s.start_pos + sum(nc) over (partition by n.lev order by n.z) - nc end as first_child, nc as n_children,
    case when np is null then -1 else sum(coalesce(np, 0)) over (order by n.lev, n.z) - np end as first_id, coalesce(np, -1) as n_ids from nodes0 n left join starts s on s.lev = n.lev + 1)"""


def box_sql(z: str, lev: str) -> tuple[str, str, str, str]:
    """Bounds of a quadrant, by summing bits."""
    w = f"(2 ** ({DEPTH + 1} - {lev}))::bigint"
    x = "(" + " + ".join(f"(({z} // {4**b}) % 2) * {1 << b}" for b in range(DEPTH)) + ")"
    y = "(" + " + ".join(f"(({z} // {2 * 4**b}) % 2) * {1 << b}" for b in range(DEPTH)) + ")"
    return f"{x} * {w}", f"{y} * {w}", f"({x} + 1) * {w}", f"({y} + 1) * {w}"


def windows_cte(n: int | None = None) -> str:
    return f"windows as ({duck(windows_sql(n))})"


def points_cte() -> str:
    return f"points as ({points_sql()})"


def layers_cte(k: int) -> str:
    return f"layers as ({layers_sql(k)})"


def vertices_cte(k: int) -> str:
    return f"vertices as ({duck(vertices_sql(k))})"
