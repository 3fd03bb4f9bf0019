"""Batched queries on the shared quadtree: windows, polygons, points, spatial-join filters."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quadindex.functions import geometry as g
from quadindex.functions.codes import morton_encode, quadrant_box, shift_right
from quadindex.operators.decompose import decompose, edge_cells, polygon_mbr, valid_edges
from quadindex.operators.pairs import shared_quadrants
from quadindex.operators.tree import Tree, owned_ids
from quadindex.session import written
from quadindex.sources.model import DEPTH

HIT = ["query_id", "lev", "z", "pos"]
_WIN, _BOX = ("xmin", "ymin", "xmax", "ymax"), ("bx1", "by1", "bx2", "by2")
#: Levels whose nodes are broadcast in a breadth-first query: at most 4 ** TOP_LEVELS nodes a level.
TOP_LEVELS = 6
#: Level of the cells in which the edges of two layers meet.
EDGE_DEPTH = 9
#: Ids of nodes that a query's hits are looked up in without a shuffle of the pairs, and pairs a task.
BROADCAST_IDS, TASK_PAIRS = 2_000_000, 4_000_000


def with_bounds(nodes: DataFrame, h: int = DEPTH) -> DataFrame:
    return nodes.withColumns(dict(zip(_BOX, quadrant_box(F.col("z"), F.col("lev"), h), strict=True)))


def _overlap(closed: bool = True) -> Column:
    return F.expr(g.box_overlaps(_WIN, _BOX, closed))


def range_query(windows: DataFrame, tree: Tree, strategy: str = "bfs", frontier_cap: int | None = None, observe: Callable[[int, DataFrame], None] | None = None) -> DataFrame:
    """(query_id, lev, z, pos) of every id-carrying node that a window (closed) intersects.

    bfs: all (query, node) pairs of a level at once; the join to the children deals the work out anew each round.
    zjoin: no level loop: a window's cover cells, on a level that follows its size, meet nodes through their codes.
    per_query: the naive nested loop of windows over nodes. dfs: every query walks a stack over a small tree.
    frontier_cap: at most about so many pairs in a round; queries above it wait.
    """
    windows = windows.dropna().select("query_id", *_WIN)
    return {"bfs": _bfs, "zjoin": _zjoin, "per_query": _naive, "dfs": _dfs}[strategy](windows, tree, frontier_cap, observe)


def _bfs(windows: DataFrame, tree: Tree, cap: int | None, observe) -> DataFrame:
    nodes = with_bounds(tree.nodes)
    depth = tree.levels.agg(F.max("lev")).first()[0]
    out: list[DataFrame] = []
    if depth is None:
        return tree.nodes.limit(0).crossJoin(windows.limit(0)).select(*HIT)

    def level(d: int) -> DataFrame:
        own = nodes.where(F.col("lev") == d)
        return F.broadcast(own) if d <= TOP_LEVELS else own

    root = level(0)
    seeds = windows.join(F.broadcast(root), _overlap())  # one node on the right
    waiting = [(0, seeds)]
    while waiting:
        d, pairs = waiting.pop()
        pairs = written(pairs.select("query_id", *_WIN, "lev", "z", "pos", "n_children", "n_ids"), "pairs")
        if observe:
            observe(d, pairs)
        out.append(pairs.where("n_ids > 0").select(*HIT))
        live = pairs.where("n_children > 0").select("query_id", *_WIN, F.col("z").alias("up"))
        if d == depth:
            continue
        n = live.count() if cap else 0
        parts = -(-n // cap) if cap and n > cap else 1
        kids = level(d + 1).withColumn("up", shift_right(F.col("z"), F.lit(2)))
        for k in range(parts):
            some = live if parts == 1 else live.where(F.pmod(F.xxhash64("query_id"), F.lit(parts)) == k)
            waiting.append((d + 1, some.join(kids, "up").where(_overlap())))
    whole = out[0]
    for x in out[1:]:
        whole = whole.unionByName(x)
    return whole


def _cells(axis: str) -> str:
    return f"sequence(greatest({axis}min, 0) div w, least({axis}max, {(2 << DEPTH) - 1}) div w)"


def _zjoin(windows: DataFrame, tree: Tree, cap, observe) -> DataFrame:
    """Each window has a level of its own, whose cells are a quarter to a half as wide as the window: at most five by five
    cells cover it. Nodes at or below the level lie in one of the cells, so codes cut to that level are equal; nodes above it
    contain a cell of theirs that meets the window, and there are few. Two equi-joins on (level, code) and the exact test."""
    nodes = with_bounds(tree.nodes.where("n_ids > 0"))
    depth = tree.levels.agg(F.max("lev")).first()[0] or 0
    windows = windows.where(f"xmax >= 0 and ymax >= 0 and xmin < {2 << DEPTH} and ymin < {2 << DEPTH}")  # the domain
    side = F.greatest(F.col("xmax") - F.col("xmin"), F.col("ymax") - F.col("ymin"), F.lit(1))
    own = F.greatest(F.lit(0), F.least(F.lit(depth), F.lit(DEPTH + 3) - F.length(F.bin(side)))).cast("int")
    cells = windows.withColumn("own", own).withColumn("clev", F.explode(F.sequence(F.lit(0), F.col("own"))))
    w = F.call_function("shiftleft", F.lit(1).cast("long"), F.lit(DEPTH + 1) - F.col("clev"))
    cells = cells.withColumn("w", w).withColumn("cx", F.explode(F.expr(_cells("x")))).withColumn("cy", F.explode(F.expr(_cells("y"))))
    cells = cells.select("query_id", *_WIN, "own", "clev", morton_encode(F.col("cx"), F.col("cy")).alias("cell"))
    used = [r[0] for r in cells.select("own").distinct().collect()]  # levels: at most DEPTH + 1
    levels = F.filter(F.array(*map(F.lit, used)) if used else F.array().cast("array<int>"), lambda x: x <= F.col("lev"))
    deep = nodes.withColumn("clev", F.explode(levels)).withColumn("cell", shift_right(F.col("z"), (F.col("lev") - F.col("clev")) * 2))
    below = cells.where("clev = own").join(deep, ["clev", "cell"]).where(_overlap()).select(*HIT)
    above = cells.where("clev < own").join(nodes, (F.col("clev") == F.col("lev")) & (F.col("cell") == F.col("z"))).where(_overlap()).select(*HIT)
    return below.unionByName(above)


def _naive(windows: DataFrame, tree: Tree, cap, observe) -> DataFrame:
    return windows.join(with_bounds(tree.nodes.where("n_ids > 0")), _overlap()).select(*HIT)


def _dfs(windows: DataFrame, tree: Tree, cap, observe, limit: int = 200_000) -> DataFrame:
    if tree.nodes.count() > limit:
        raise ValueError(f"depth-first walks are for trees of up to {limit} nodes")
    rows = with_bounds(tree.nodes).orderBy("pos").select("lev", "z", "pos", "first_child", "n_children", "n_ids", *_BOX).toPandas()
    shared = windows.sparkSession.sparkContext.broadcast(rows.set_index("pos").sort_index())

    def walk(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = shared.value
        lev, z, first, n, ids = (t[c].to_numpy() for c in ("lev", "z", "first_child", "n_children", "n_ids"))
        box = t[list(_BOX)].to_numpy()
        for batch in it:
            found = []
            for q in batch.itertuples(index=False):
                stack = [0] if len(t) else []
                while stack:
                    p = stack.pop()
                    b = box[p]
                    if q.xmin <= b[2] and b[0] <= q.xmax and q.ymin <= b[3] and b[1] <= q.ymax:
                        if ids[p] > 0:
                            found.append((q.query_id, lev[p], z[p], p))
                        stack += range(first[p], first[p] + n[p]) if n[p] else []
            yield pd.DataFrame(found, columns=HIT)

    return windows.mapInPandas(walk, "query_id long, lev int, z long, pos long")


def resolve_ids(hits: DataFrame, tree: Tree) -> DataFrame:
    """(query_id, polygon_id): the ids of the hit nodes, each once. Hits are dealt out by query, so that no pair is shuffled
    while the ids fit into a broadcast; more ids meet the hits by a shuffle."""
    if tree.ids.count() <= BROADCAST_IDS:
        hits = written(hits.select("query_id", "pos"), "hits")
        n = hits.groupBy("pos").count().join(tree.nodes.select("pos", "n_ids"), "pos").agg(F.sum(F.expr("count * n_ids"))).first()[0] or 0
        tasks = max(hits.sparkSession.sparkContext.defaultParallelism, -(-n // TASK_PAIRS))
        return hits.repartition(int(tasks), "query_id").join(F.broadcast(owned_ids(tree, "pos")), "pos").select("query_id", "polygon_id").distinct()
    return hits.join(owned_ids(tree, "pos"), "pos").select("query_id", "polygon_id").distinct()


def hit_ids(hits: DataFrame, tree: Tree) -> DataFrame:
    """polygon_id of all ids on a node that any query hits, each once: a node's ids are looked up once, however many hit it."""
    return owned_ids(tree, "pos").join(hits.select("pos").distinct(), "pos", "left_semi").select("polygon_id").distinct()


def quadrant_pairs(cover: DataFrame, nodes: DataFrame, test: str = "code") -> DataFrame:
    """Rows of cover joined to the id-carrying nodes whose quadrant equals, contains or is contained in theirs.

    code: two equi-joins over ancestors' codes. box: open rectangle overlap, by cells of a coarse level."""
    nodes = nodes.where("n_ids > 0").select(F.col("lev").alias("nlev"), F.col("z").alias("nz"), "pos", "first_id", "n_ids")
    if test == "box":
        q = cover.withColumns(dict(zip(_WIN, quadrant_box(F.col("z"), F.col("lev")), strict=True)))
        n = nodes.withColumns(dict(zip(_BOX, quadrant_box(F.col("nz"), F.col("nlev")), strict=True)))
        top = 4
        high = n.where(F.col("nlev") < top)
        deep = n.where(F.col("nlev") >= top).withColumn("cell", shift_right(F.col("nz"), (F.col("nlev") - top) * 2))
        qlow = q.where(F.col("lev") >= top).withColumn("cell", shift_right(F.col("z"), (F.col("lev") - top) * 2))
        fan = F.sequence(F.lit(0).cast("long"), F.call_function("shiftleft", F.lit(1).cast("long"), ((F.lit(top) - F.col("lev")) * 2).cast("int")) - 1)
        qhigh = q.where(F.col("lev") < top).withColumn("__c", F.explode(fan)).withColumn("cell", F.call_function("shiftleft", F.col("z"), ((F.lit(top) - F.col("lev")) * 2).cast("int")) + F.col("__c")).drop("__c")
        cols = [*cover.columns, "pos", "nlev", "nz", "first_id", "n_ids"]
        out = qlow.unionByName(qhigh).join(deep, "cell").where(_overlap(False)).select(*cols)
        return out.unionByName(q.join(F.broadcast(high), _overlap(False)).select(*cols))  # at most 4 ** top nodes
    up = cover.withColumn("nlev", F.explode(F.sequence(F.lit(0), F.col("lev")))).withColumn("nz", shift_right(F.col("z"), (F.col("lev") - F.col("nlev")) * 2))
    above = up.join(nodes, ["nlev", "nz"])
    down = nodes.where("nlev > 0").withColumn("lev", F.explode(F.sequence(F.lit(0), F.col("nlev") - 1))).withColumn("z", shift_right(F.col("nz"), (F.col("nlev") - F.col("lev")) * 2))
    below = cover.join(down, ["lev", "z"])
    cols = [*cover.columns, "pos", "nlev", "nz", "first_id", "n_ids"]
    return above.select(*cols).unionByName(below.select(*cols))


def query_cover(query_edges: DataFrame, max_depth: int) -> DataFrame:
    return decompose(query_edges, max_depth).withColumnRenamed("polygon_id", "query_id")


def polygon_query(query_edges: DataFrame, tree: Tree, max_depth: int, test: str = "code") -> DataFrame:
    """(query_id, lev, z, pos) of the id-carrying nodes that a query polygon's cover meets; query_id is its polygon_id."""
    pairs = quadrant_pairs(query_cover(query_edges, max_depth), tree.nodes, test)
    return pairs.select("query_id", F.col("nlev").alias("lev"), F.col("nz").alias("z"), "pos").distinct()


def hit_polygons(query_edges: DataFrame, tree: Tree, max_depth: int) -> DataFrame:
    """(query_id, polygon_id, certain): certain if an inside quadrant of one meets an inside quadrant of the other."""
    pairs = quadrant_pairs(query_cover(query_edges, max_depth), tree.nodes)
    owned = pairs.withColumn("at", F.explode(F.sequence(F.col("first_id"), F.col("first_id") + F.col("n_ids") - 1)))
    owned = owned.select("query_id", "rel", "at").join(tree.ids.select(F.col("pos").alias("at"), "polygon_id", F.col("rel").alias("own")), "at")
    return owned.groupBy("query_id", "polygon_id").agg(F.bool_or((F.col("rel") == "B") & (F.col("own") == "B")).alias("certain"))


def join_candidates(left: DataFrame, right: DataFrame, max_depth: int) -> DataFrame:
    """(left_id, right_id) of polygons whose covers share a quadrant: covers meet by code, no tree is needed."""
    covers = (decompose(e, max_depth).select("polygon_id", "z", "lev", F.lit(True).alias("inside")) for e in (left, right))
    return shared_quadrants(*covers).select("left_id", "right_id")


def refine(candidates: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """The candidates whose polygons really intersect (touching counts): borders cross or touch, or one has a vertex of
    the other inside."""
    pairs = candidates.select("left_id", "right_id").distinct()
    # a crossing lies in a cell that both edges touch: edges meet there, each once, whatever the number of candidates
    w = 1 << (DEPTH + 1 - EDGE_DEPTH)

    def celled(edges: DataFrame, p: str) -> DataFrame:
        cells = edge_cells(valid_edges(edges).select("polygon_id", "x1", "y1", "x2", "y2"), w, ["polygon_id", "x1", "y1", "x2", "y2"])
        return cells.select(F.col("polygon_id").alias({"a": "left_id", "b": "right_id"}[p]), *[F.col(c).alias(f"{p}{c}") for c in ("x1", "y1", "x2", "y2")], "cx", "cy")

    def turn(p: str, q: str, x: str, y: str) -> str:
        return f"(({p}x2 - {p}x1) * ({y} - {p}y1) - ({p}y2 - {p}y1) * ({x} - {p}x1))"

    near = " and ".join(f"least(a{c}1, a{c}2) <= greatest(b{c}1, b{c}2) and least(b{c}1, b{c}2) <= greatest(a{c}1, a{c}2)" for c in "xy")
    cross = f"{near} and sign({turn('a', 'b', 'bx1', 'by1')}) * sign({turn('a', 'b', 'bx2', 'by2')}) <= 0 and sign({turn('b', 'a', 'ax1', 'ay1')}) * sign({turn('b', 'a', 'ax2', 'ay2')}) <= 0"
    met = written(celled(left, "a").join(celled(right, "b"), ["cx", "cy"]).where(cross).select("left_id", "right_id").distinct(), "crossing")
    crossing = pairs.join(met, ["left_id", "right_id"], "left_semi")
    rest = written(pairs.join(met, ["left_id", "right_id"], "left_anti"), "rest")

    def inside(outer: DataFrame, inner: DataFrame, o: str, i: str) -> DataFrame:
        one = inner.where("not is_hole").groupBy("polygon_id").agg(F.min_by(F.struct("x1", "y1"), F.struct("ring_id", "edge_no")).alias("p")).select(F.col("polygon_id").alias(i), F.col("p.x1").alias("x"), F.col("p.y1").alias("y"))
        asked = rest.join(one, i).select(F.col(i).alias("point_id"), F.col(o).alias("polygon_id"), "x", "y")
        return point_in_polygon(asked, outer).select(F.col("point_id").alias(i), F.col("polygon_id").alias(o)).select("left_id", "right_id")

    return crossing.unionByName(inside(left, right, "left_id", "right_id")).unionByName(inside(right, left, "right_id", "left_id")).distinct()


def point_query(points: DataFrame, tree: Tree, exact: DataFrame | None = None) -> DataFrame:
    """(point_id, polygon_id) by the codes of a point's ancestors; with the polygons' edges, candidates that don't
    contain the point go."""
    cell = morton_encode(F.floor(F.col("x") / 2), F.floor(F.col("y") / 2))
    depth = tree.levels.agg(F.max("lev")).first()[0] or 0
    up = points.dropna(subset=["point_id", "x", "y"]).select("point_id", "x", "y", cell.alias("c")).withColumn("lev", F.explode(F.sequence(F.lit(0), F.lit(depth)))).withColumn("z", shift_right(F.col("c"), (F.lit(DEPTH) - F.col("lev")) * 2))
    found = up.join(owned_ids(tree, "lev", "z"), ["lev", "z"]).select("point_id", "polygon_id", "rel", "x", "y")
    if exact is None:
        return found.select("point_id", "polygon_id").distinct()
    sure = found.where("rel = 'B'").select("point_id", "polygon_id")
    asked = found.where("rel <> 'B'").select("point_id", "polygon_id", "x", "y").distinct()
    return sure.unionByName(point_in_polygon(asked, exact)).distinct()


def points_in_bounds(points: DataFrame, edges: DataFrame) -> DataFrame:
    """(point_id, polygon_id, x, y) of the points in a polygon's bounds; both sides meet in coarse cells."""
    side = 1 << (DEPTH + 1 - 5)
    box = polygon_mbr(edges)
    for a in "xy":
        box = box.withColumn(f"c{a}", F.explode(F.sequence(F.floor(F.col(f"{a}min") / side), F.floor(F.col(f"{a}max") / side))))
    celled = points.select("point_id", "x", "y", F.floor(F.col("x") / side).alias("cx"), F.floor(F.col("y") / side).alias("cy"))
    return celled.join(box, ["cx", "cy"]).where("x between xmin and xmax and y between ymin and ymax").select("point_id", "polygon_id", "x", "y")


def _by_rows(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(polygon_id, tall): the height of a polygon's rows, such that there are half as many rows as edges; and edges with
    row, once for each row they reach into. A horizontal edge crosses no ray."""
    edges = edges.where("y1 <> y2").select("polygon_id", "x1", "y1", "x2", "y2")
    tall = edges.groupBy("polygon_id").agg(F.expr("greatest(2L, 2 * (max(greatest(y1, y2)) - min(least(y1, y2))) div count(1))").alias("tall"))
    rows = edges.join(tall, "polygon_id").withColumn("row", F.explode(F.expr("sequence(least(y1, y2) div tall, greatest(y1, y2) div tall)")))
    return tall, rows.drop("tall")


def point_in_polygon(pairs: DataFrame, edges: DataFrame) -> DataFrame:
    """The (point_id, polygon_id, x, y) pairs whose point is in the polygon: an odd number of edges to its right, over
    all rings. A point meets the edges in its own row of the polygon only, whatever the polygon's size."""
    tall, edges = _by_rows(edges)
    points = pairs.select("point_id", "polygon_id", F.col("x").alias("px"), F.col("y").alias("py")).join(tall, "polygon_id").withColumn("row", F.expr("py div tall")).drop("tall")
    rows = points.join(edges, ["polygon_id", "row"]).groupBy("polygon_id", "row", "point_id")  # grouped where they meet
    return rows.agg(F.expr(f"sum(if({g.crosses_ray('px', 'py')}, 1, 0)) % 2").alias("odd")).where("odd = 1").select("point_id", "polygon_id")
