"""Polygon decomposition: all polygons' undecided quadrants form one frontier that is refined level by level.

Relations of a quadrant to its polygon: A outside, H in a hole, B inside, C a border edge touches it, E it encloses a
hole and nothing else touches it. C and E are split until ``max_depth``; A and H are dropped unless they are asked for.

Kernels of the test give the same relations:
* ``sweep``: no rounds. Each edge names the finest cells it touches; their ancestors are all undecided quadrants of all
  levels at once. The children that nothing touches are leaves, and a running count of the edges that cross a row of cells
  to their left tells inside from outside. Work follows the border's cells, not edges times quadrants.
* ``clip``, level by level: a quadrant keeps only the edges that touch it, so a test costs the local edges, not the
  polygon's. The inside flags of a child's corner are its parent's, changed by the clipped edges between both corners.
* ``join``, level by level: quadrants meet all edges of their polygon by an equi-join, then one aggregate.
* ``array``, level by level: the edges are an array on the polygon's row, searched by higher-order functions (small
  polygons).
"""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from quadindex.functions import geometry as g
from quadindex.functions.codes import ancestor, common_depth, min_enclosing_quadrant, morton_decode, morton_encode, shift_left
from quadindex.operators.primitives import exclusive_scan
from quadindex.session import Written, written
from quadindex.sources.model import DEPTH

QUAD = ["polygon_id", "z", "lev"]
#: Tasks of a capped round; parts above that share them, one after the other.
MOST_TASKS = 4096
Counter = Callable[[int, DataFrame], None]


def valid_edges(edges: DataFrame) -> DataFrame:
    """Rows with an id and both ends."""
    return edges.dropna(subset=["polygon_id", "x1", "y1", "x2", "y2"])


def polygon_mbr(edges: DataFrame) -> DataFrame:
    return edges.where("not is_hole").groupBy("polygon_id").agg(F.min(F.least("x1", "x2")).alias("xmin"), F.min(F.least("y1", "y2")).alias("ymin"), F.max(F.greatest("x1", "x2")).alias("xmax"), F.max(F.greatest("y1", "y2")).alias("ymax"))


def seed_quadrants(edges: DataFrame, max_depth: int, h: int = DEPTH) -> DataFrame:
    """(polygon_id, z, lev): minimum enclosing quadrants, not deeper than max_depth."""
    z, lev = min_enclosing_quadrant(F.col("xmin"), F.col("ymin"), F.col("xmax"), F.col("ymax"), max_depth, h)
    return polygon_mbr(edges).select("polygon_id", z.alias("z"), lev.alias("lev"))


def with_hole_bounds(edges: DataFrame) -> DataFrame:
    """Edges with their hole's bounds hx1, hy1, hx2, hy2 (null for outer edges)."""
    holes = edges.where("is_hole").groupBy("polygon_id", "ring_id").agg(F.min(F.least("x1", "x2")).alias("hx1"), F.min(F.least("y1", "y2")).alias("hy1"), F.max(F.greatest("x1", "x2")).alias("hx2"), F.max(F.greatest("y1", "y2")).alias("hy2"))
    return edges.select("polygon_id", "ring_id", "is_hole", "x1", "y1", "x2", "y2").join(holes, ["polygon_id", "ring_id"], "left")


def split(quads: DataFrame, levels: int = 1, max_depth: int | None = None) -> DataFrame:
    """Children ``levels`` deeper (never below max_depth); other columns are kept."""
    step = F.lit(levels) if max_depth is None else F.least(F.lit(levels), F.lit(max_depth) - F.col("lev"))
    fan = F.sequence(F.lit(0).cast("long"), shift_left(F.lit(1).cast("long"), step * 2) - 1)
    out = quads.withColumn("__step", step).withColumn("__c", F.explode(fan))
    out = out.withColumn("z", shift_left(F.col("z"), F.col("__step") * 2) + F.col("__c")).withColumn("lev", (F.col("lev") + F.col("__step")).cast("int"))
    return out.drop("__step", "__c")


def with_box(quads: DataFrame, h: int = DEPTH) -> DataFrame:
    """Adds ox, oy (lower-left corner) and ow (side)."""
    x, y = morton_decode(F.col("z"))
    w = shift_left(F.lit(1).cast("long"), F.lit(h + 1) - F.col("lev"))
    return quads.withColumn("ow", w).withColumn("ox", x * w).withColumn("oy", y * w)


_TOUCH = g.touches("ox", "oy", "ow")
_HOLE_INSIDE = "(is_hole and hx1 > ox and hy1 > oy and hx2 < ox + ow and hy2 < oy + ow)"
_REL = "case when border then 'C' when ring then 'E' when outer_in = 0 then 'A' when hole_in = 1 then 'H' else 'B' end"


def classify(quads: DataFrame, edges: DataFrame, kernel: str = "auto", h: int = DEPTH, array_limit: int = 100) -> DataFrame:
    """quads (polygon_id, z, lev) with rel, each tested against its whole polygon. ``auto`` takes the array kernel for
    polygons of fewer than array_limit edges and the join kernel for the others."""
    edges = with_hole_bounds(valid_edges(edges))
    if kernel == "auto":
        sizes = edges.groupBy("polygon_id").agg(F.count(F.lit(1)).alias("__n"))
        sized = quads.select(*QUAD).join(sizes, "polygon_id")
        small, big = (sized.where(c).drop("__n") for c in (F.col("__n") < array_limit, F.col("__n") >= array_limit))
        few = edges.join(sizes.where(F.col("__n") < array_limit).select("polygon_id"), "polygon_id", "left_semi")
        return _classify_array(small, few, h).unionByName(_classify_join(big, edges, h))
    return {"join": _classify_join, "array": _classify_array}[kernel](quads.select(*QUAD), edges, h)


def _classify_join(quads: DataFrame, edges: DataFrame, h: int) -> DataFrame:
    rows = with_box(quads, h).join(edges, "polygon_id")
    ray = g.crosses_ray("ox", "oy")
    out = rows.groupBy(*QUAD).agg(
        F.bool_or(F.expr(f"{_TOUCH} and not coalesce({_HOLE_INSIDE}, false)")).alias("border"),
        F.bool_or(F.expr(f"{_TOUCH} and coalesce({_HOLE_INSIDE}, false)")).alias("ring"),
        F.expr(f"sum(if(not is_hole and {ray}, 1, 0)) % 2").alias("outer_in"),
        F.expr(f"sum(if(is_hole and {ray}, 1, 0)) % 2").alias("hole_in"),
    )
    return out.select(*QUAD, F.expr(_REL).alias("rel"))


def _classify_array(quads: DataFrame, edges: DataFrame, h: int) -> DataFrame:
    names = ["is_hole", "x1", "y1", "x2", "y2", "hx1", "hy1", "hx2", "hy2"]
    packed = edges.groupBy("polygon_id").agg(F.collect_list(F.struct(*names)).alias("es"))

    def of(text: str) -> str:
        return re.sub(r"\b(is_hole|[xy][12]|h[xy][12])\b", r"e.\1", text)

    inside, touch, ray = f"coalesce({_HOLE_INSIDE}, false)", _TOUCH, g.crosses_ray("ox", "oy")
    rows = with_box(quads, h).join(packed, "polygon_id")
    out = rows.select(
        *QUAD,
        F.expr(f"exists(es, e -> {of(touch)} and not {of(inside)})").alias("border"),
        F.expr(f"exists(es, e -> {of(touch)} and {of(inside)})").alias("ring"),
        F.expr(f"aggregate(es, 0, (n, e) -> n + if(not e.is_hole and {of(ray)}, 1, 0)) % 2").alias("outer_in"),
        F.expr(f"aggregate(es, 0, (n, e) -> n + if(e.is_hole and {of(ray)}, 1, 0)) % 2").alias("hole_in"),
    )
    return out.select(*QUAD, F.expr(_REL).alias("rel"))


def of(text: str) -> str:
    """The predicate's text on the fields of an edge e in an array."""
    return re.sub(r"\b(is_hole|[xy][12]|h[xy][12])\b", r"e.\1", text)


def edge_cells(rows: DataFrame, w: int, keep: list[str]) -> DataFrame:
    """The columns keep, and cx, cy: the cells of side w that an edge touches, borders included."""
    # from the left end to the right one, column by column; both ends are odd, so only crossings meet borders of cells
    for n, sql in (("ax", "least(x1, x2)"), ("bx", "greatest(x1, x2)"), ("ay", "if(x1 <= x2, y1, y2)"), ("by", "if(x1 <= x2, y2, y1)")):
        rows = rows.withColumn(n, F.expr(sql))
    rows = rows.select(*keep, "ax", "bx", "ay", "by", F.explode(F.expr(f"sequence(ax div {w}, bx div {w})")).alias("cx"))
    # heights times the edge's width at both ends of its part in the column
    left, right = (f"(ay * greatest(bx - ax, 1) + ({x} - ax) * (by - ay))" for x in (f"greatest(ax, cx * {w})", f"least(bx, (cx + 1) * {w})"))
    rows = rows.withColumn("low", F.expr(f"if(ax = bx, least(ay, by), least({left}, {right}))")).withColumn("high", F.expr(f"if(ax = bx, greatest(ay, by), greatest({left}, {right}))"))
    unit = f"(greatest(bx - ax, 1) * {w})"
    return rows.withColumn("cy", F.explode(F.expr(f"sequence((low - 1) div {unit}, high div {unit})"))).select(*keep, "cx", "cy")


def _touched(edges: DataFrame, seeds: DataFrame, max_depth: int, h: int, step: int = 1) -> DataFrame:
    """(polygon_id, lev, z, ring_lev, slev): every quadrant below the seeds that an edge touches, on every step-th level below
    the seed's (slev) and on max_depth. ring_lev: the deepest level at which all that touches it is holes that the quadrant
    there encloses (-1: none)."""
    rows = with_hole_bounds(edges).join(seeds.select("polygon_id", F.col("z").alias("sz"), F.col("lev").alias("slev")), "polygon_id")
    hole_lev = common_depth(morton_encode(F.floor(F.col("hx1") / 2), F.floor(F.col("hy1") / 2)), morton_encode(F.floor(F.col("hx2") / 2), F.floor(F.col("hy2") / 2)), h)
    rows = rows.withColumn("ring_lev", F.when(F.col("is_hole"), hole_lev).otherwise(-1))
    rows = edge_cells(rows, 1 << (h + 1 - max_depth), ["polygon_id", "sz", "slev", "ring_lev"])
    rows = rows.select("polygon_id", "sz", "slev", "ring_lev", morton_encode(F.col("cx"), F.col("cy")).alias("z"))
    rows = rows.where(ancestor(F.col("z"), F.lit(max_depth) - F.col("slev")) == F.col("sz"))
    levels = F.sequence("slev", F.lit(max_depth))
    if step > 1:
        levels = F.filter(levels, lambda x: ((x - F.col("slev")) % step == 0) | (x == max_depth))
    rows = rows.withColumn("lev", F.explode(levels))
    rows = rows.withColumn("z", ancestor(F.col("z"), F.lit(max_depth) - F.col("lev")))
    return rows.groupBy("polygon_id", "lev", "z").agg(F.min("ring_lev").alias("ring_lev"), F.first("slev").alias("slev"))


def _crossings(edges: DataFrame, max_depth: int, h: int) -> DataFrame:
    """(polygon_id, row, col, n_outer, n_hole): how many edges cross the lower border of a row of finest cells in the
    column col."""
    w = 1 << (h + 1 - max_depth)
    for n, sql in (("ly", "least(y1, y2)"), ("hy", "greatest(y1, y2)"), ("lx", "if(y1 <= y2, x1, x2)"), ("hx", "if(y1 <= y2, x2, x1)")):
        edges = edges.withColumn(n, F.expr(sql))
    edges = edges.where(F.expr(f"ly div {w} < hy div {w}"))
    rows = edges.select("polygon_id", "is_hole", "ly", "hy", "lx", "hx", F.explode(F.expr(f"sequence(ly div {w} + 1, hy div {w})")).alias("row"))
    rows = rows.withColumn("col", F.expr(f"(lx * (hy - ly) + (row * {w} - ly) * (hx - lx)) div ((hy - ly) * {w})"))
    return rows.groupBy("polygon_id", "row", "col").agg(F.expr("sum(if(is_hole, 0, 1))").alias("n_outer"), F.expr("sum(if(is_hole, 1, 0))").alias("n_hole"))


def sweep(edges: DataFrame, seeds: DataFrame, max_depth: int, h: int = DEPTH, keep_outside: bool = False, step: int = 1, observe: Counter | None = None) -> DataFrame:
    """The cover of polygons whose enclosing quadrants are seeds (one each, above max_depth), all levels at once. step:
    levels between a quadrant and its parts (at most 3, so that one long marks them); observe(round, tested) is handed what
    a frontier would test in each round."""
    touched = Written(_touched(edges, seeds, max_depth, h, step), "touched")
    undecided = F.expr("if(lev > ring_lev, 'C', 'E')").alias("rel")
    final = touched.df.where(F.col("lev") == max_depth).select(*QUAD, undecided)
    up = F.lit(1) if step == 1 else F.expr(f"if((lev - slev) % {step} = 0, {step}, (lev - slev) % {step})")
    met = touched.df.where("lev > slev").withColumn("up", up)
    met = met.groupBy("polygon_id", "slev", "up", (F.col("lev") - F.col("up")).alias("plev"), ancestor(F.col("z"), F.col("up")).alias("pz"))
    met = met.agg(F.bit_or(F.expr("shiftleft(1L, cast(z & (shiftleft(1L, 2 * up) - 1) as int))")).alias("met"))
    leaves = met.withColumn("c", F.explode(F.expr("sequence(0, shiftleft(1, 2 * up) - 1)"))).where("shiftright(met, c) & 1 = 0")
    leaves = leaves.select("polygon_id", F.expr("shiftleft(pz, 2 * up) + c").alias("z"), (F.col("plev") + F.col("up")).alias("lev"), "slev")
    x, y = morton_decode(F.col("z"))
    down = F.lit(max_depth) - F.col("lev")
    leaves = leaves.select("polygon_id", shift_left(y, down).alias("row"), shift_left(x, down).alias("col"), F.lit(0).cast("long").alias("n_outer"), F.lit(0).cast("long").alias("n_hole"), "z", "lev", "slev")
    events = _crossings(edges, max_depth, h).select("*", F.lit(None).cast("long").alias("z"), F.lit(None).cast("int").alias("lev"), F.lit(None).cast("int").alias("slev"))
    line = Window.partitionBy("polygon_id", "row").orderBy("col").rangeBetween(Window.unboundedPreceding, -1)
    placed = events.unionByName(leaves)
    for k in ("outer", "hole"):
        placed = placed.withColumn(f"{k}_in", F.coalesce(F.sum(f"n_{k}").over(line), F.lit(0)) % 2)
    placed = placed.where("z is not null").select(*QUAD, "slev", F.expr("case when outer_in = 0 then 'A' when hole_in = 1 then 'H' else 'B' end").alias("rel"))
    cover = written(final.unionByName((placed if keep_outside else placed.where("rel = 'B'")).drop("slev")), "cover")
    if observe:
        tested = touched.df.where("lev > slev").select(*QUAD, "slev", undecided).unionByName(placed)
        for k in range(1, -(-max_depth // step) + 1):
            observe(k, tested.where(F.ceil((F.col("lev") - F.col("slev")) / step) == k).drop("slev"))
    else:
        touched.drop()
    return cover


class _Clipped:
    """State of the clip kernel: live quadrants with corner flags, and (quadrant, touching edge) pairs. Corners travel
    along as columns, so a child's is two additions."""

    def __init__(self, h: int, live: DataFrame, pairs: DataFrame, n: int):
        self.h, self.live, self.pairs, self.n = h, live, pairs, n

    @classmethod
    def start(cls, edges: DataFrame, seeds: DataFrame, h: int, enclosing: bool) -> _Clipped:
        """enclosing: seeds are their polygons' enclosing quadrants. Nothing of a polygon lies at such a corner: borders of
        quadrants are even, vertices odd. The corners of other seeds are tested against their whole polygon."""
        pairs = with_hole_bounds(edges).join(with_box(seeds.select(*QUAD), h), "polygon_id")
        if enclosing:
            live = seeds.select(*QUAD, F.lit(0).alias("outer_in"), F.lit(0).alias("hole_in"))
        else:
            ray = g.crosses_ray("ox", "oy")
            odd = [F.expr(f"cast(sum(if({c} and {ray}, 1, 0)) % 2 as int)").alias(n) for n, c in (("outer_in", "not is_hole"), ("hole_in", "is_hole"))]
            live = written(pairs.groupBy(*QUAD).agg(*odd), "live")
            pairs = pairs.where(_TOUCH)
        return cls(h, live, written(pairs.drop("ow"), "pairs"), live.count())

    def step(self, levels: int, max_depth: int) -> tuple[DataFrame, _Clipped]:
        """One round: all tested children with rel, and the state that goes on. What the edges do to the children is
        worked out and written once."""
        down = f"least({levels}, {max_depth} - lev)"
        rows = self.pairs.withColumn("c", F.explode(F.expr(f"sequence(0L, shiftleft(1L, 2 * {down}) - 1L)")))
        rows = rows.withColumnsRenamed({"z": "pz", "lev": "plev", "ox": "px", "oy": "py"}).withColumn("lev", F.expr(f"plev + {down.replace('lev', 'plev')}"))
        bit_x = " + ".join(f"shiftleft(shiftright(c, {2 * b}) & 1L, {b})" for b in range(levels))
        bit_y = " + ".join(f"shiftleft(shiftright(c, {2 * b + 1}) & 1L, {b})" for b in range(levels))
        rows = rows.withColumn("ow", F.expr(f"shiftleft(1L, {self.h + 1} - lev)")).withColumn("z", F.expr("shiftleft(pz, 2 * (lev - plev)) + c"))
        rows = rows.withColumn("ox", F.expr(f"px + ({bit_x}) * ow")).withColumn("oy", F.expr(f"py + ({bit_y}) * ow"))
        rows = rows.withColumn("touch", F.expr(_TOUCH)).withColumn("in_hole", F.expr(f"coalesce({_HOLE_INSIDE}, false)")).withColumn("change", F.expr(g.corner_change("px", "py", "(ox - px)", "(oy - py)")))
        done = written(rows.where("touch or change = 1").select(*self.pairs.columns, "touch", "in_hole", "change"), "touched")
        what = done.groupBy(*QUAD).agg(
            F.bool_or(F.expr("touch and not in_hole")).alias("border"),
            F.bool_or(F.expr("touch and in_hole")).alias("ring"),
            F.expr("cast(sum(if(is_hole, 0, change)) % 2 as int)").alias("d_outer"),
            F.expr("cast(sum(if(is_hole, change, 0)) % 2 as int)").alias("d_hole"),
        )
        kids = split(self.live, levels, max_depth).join(what, QUAD, "left")
        flags = [F.expr(f"{k}_in ^ coalesce(d_{k}, 0)").alias(f"{k}_in") for k in ("outer", "hole")]
        part = ["part"] if "part" in self.live.columns else []
        kids = kids.select(*QUAD, *part, F.expr("coalesce(border, false)").alias("border"), F.expr("coalesce(ring, false)").alias("ring"), *flags)
        tested = written(kids.select(*QUAD, *part, "outer_in", "hole_in", F.expr(_REL).alias("rel")), "rounds")
        live = tested.where(F.col("rel").isin("C", "E") & (F.col("lev") < max_depth)).drop("rel")
        pairs = done.where((F.col("lev") < max_depth) & F.col("touch")).select(*self.pairs.columns)
        return tested, _Clipped(self.h, live, pairs, live.count())

    def dealt(self, cap: int) -> _Clipped:
        """The state in parts of cap live quadrants each, the last one of what is left; a part's edges are one task's."""
        live = written(_numbered(self.live.drop("part"), self.n, cap), "dealt")
        tasks = min(MOST_TASKS, -(-self.n // cap))
        pairs = self.pairs.drop("part").join(live.select(*QUAD, "part"), QUAD)
        return _Clipped(self.h, live, pairs.repartitionById(tasks, F.col("part") % tasks), self.n)


def _numbered(live: DataFrame, n: int, cap: int) -> DataFrame:
    """live with part: its running number, in buckets of the quadrant's hash, divided by cap."""
    buckets = F.pmod(F.xxhash64(*QUAD), F.lit(max(1, min(4096, n // max(1, cap)))))
    return exclusive_scan(live, F.lit(1), "__no", QUAD, [buckets]).withColumn("part", F.expr(f"cast(__no div {cap} as int)")).drop("__no")


def decompose(
    edges: DataFrame,
    max_depth: int = 12,
    kernel: str | None = None,
    split_levels: int = 1,
    frontier_cap: int | None = None,
    keep_outside: bool = False,
    seeds: DataFrame | None = None,
    h: int = DEPTH,
    observe: Counter | None = None,
) -> DataFrame:
    """Cover (polygon_id, z, lev, rel) of every polygon in edges.

    kernel: ``sweep`` unless an option below, which only rounds can follow, is used; then ``clip``. split_levels: how many
    levels one round goes down (fan-out 4, 16, 64). frontier_cap: at most so many live quadrants a part of a round. The clip
    kernel's parts are tasks, which wait for a free core; those of the other kernels are rounds of their own. seeds: quadrants to start from instead of the enclosing ones (they are split untested). observe(round, tested)
    sees each round's tested quadrants.
    """
    edges = valid_edges(edges)
    rounds = split_levels > 3 or frontier_cap is not None or seeds is not None
    kernel = kernel or ("clip" if rounds else "sweep")
    if kernel not in ("sweep", "clip", "join", "array") or kernel == "sweep" and rounds:
        raise ValueError(f"kernel {kernel} can't do this")
    if frontier_cap is not None and frontier_cap < 1:
        raise ValueError("frontier_cap is at least 1")
    enclosing = seeds is None
    seeds = written(seed_quadrants(edges, max_depth, h) if enclosing else seeds.select(*QUAD), "seeds")
    done = [seeds.where(F.col("lev") >= max_depth).withColumn("rel", F.lit("C"))]
    live = seeds.where(F.col("lev") < max_depth)
    wanted = F.col("rel").isin("A", "H", "B") if keep_outside else F.col("rel") == "B"
    final = F.col("rel").isin("C", "E") & (F.col("lev") >= max_depth)
    number = 0

    def finished(tested: DataFrame, parts: int = 1) -> None:
        nonlocal number
        if not observe:
            number += parts
        else:
            for i in range(parts):
                number += 1
                observe(number, tested if parts == 1 else tested.where(F.col("part") == i))
        done.append(tested.where(wanted | final).select(*QUAD, "rel"))

    if kernel == "sweep":
        done.append(sweep(edges, live, max_depth, h, keep_outside, split_levels, observe))
    elif kernel == "clip":
        state = _Clipped.start(edges, live, h, enclosing)
        while state.n:
            parts = -(-state.n // frontier_cap) if frontier_cap else 1
            if frontier_cap:
                state = state.dealt(frontier_cap)
            tested, state = state.step(split_levels, max_depth)
            finished(tested, parts)
    else:
        waiting = [(live, live.count())]
        while waiting:
            part, n = waiting.pop()
            if frontier_cap and n > frontier_cap:
                dealt = written(_numbered(part, n, frontier_cap), "dealt")
                waiting += [(dealt.where(F.col("part") == i).drop("part"), min(frontier_cap, n - i * frontier_cap)) for i in range(-(-n // frontier_cap))]
            elif n:
                tested = written(classify(split(part, split_levels, max_depth), edges, kernel, h), "round")
                finished(tested)
                more = tested.where(F.col("rel").isin("C", "E") & (F.col("lev") < max_depth)).select(*QUAD)
                waiting.append((more, more.count()))
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out


def resume(cover: DataFrame, edges: DataFrame, old_depth: int, max_depth: int, **options) -> DataFrame:
    """Continues a cover that stopped at old_depth down to max_depth."""
    open_ = F.col("rel").isin("C", "E") & (F.col("lev") == old_depth)
    return cover.where(~open_).unionByName(decompose(edges, max_depth, seeds=cover.where(open_), **options))


def decompose_recursive(edges: DataFrame, max_depth: int, h: int = DEPTH) -> DataFrame:
    """The same cover by one recursive SQL statement; the depth of its recursion is limited, its rows are not."""
    seeds = written(seed_quadrants(edges, max_depth, h), "seeds")
    names = ["is_hole", "x1", "y1", "x2", "y2", "hx1", "hy1", "hx2", "hy2"]
    # aggregates aren't allowed in the recursive part: the polygon's edges are an array, which the walk looks up
    es = written(with_hole_bounds(valid_edges(edges)).groupBy("polygon_id").agg(F.collect_list(F.struct(*names)).alias("es")), "edges")
    ray, touch = g.crosses_ray("ox", "oy"), _TOUCH
    xs = " | ".join(f"(shiftright(z, {i}) & {1 << i}L)" for i in range(h))
    ys = " | ".join(f"(shiftright(z, {i + 1}) & {1 << i}L)" for i in range(h))
    inside = of(f"coalesce({_HOLE_INSIDE}, false)")
    spark = edges.sparkSession
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "-1")  # max_depth bounds the recursion; the walk runs before the setting is put back
    try:
        out = spark.sql(
            f"""with recursive walk(polygon_id, z, lev, rel) as (
              select polygon_id, z, lev, 'C' from {{seeds}}
              union all
              select polygon_id, z, lev, case when exists(es, e -> {of(touch)} and not {inside}) then 'C' when exists(es, e -> {of(touch)} and {inside}) then 'E'
                  when aggregate(es, 0, (n, e) -> n + if(not e.is_hole and {of(ray)}, 1, 0)) % 2 = 0 then 'A'
                  when aggregate(es, 0, (n, e) -> n + if(e.is_hole and {of(ray)}, 1, 0)) % 2 = 1 then 'H' else 'B' end
              from (select k.polygon_id, z, lev, es, shiftleft(1L, {h + 1} - lev) as ow, ({xs}) * shiftleft(1L, {h + 1} - lev) as ox, ({ys}) * shiftleft(1L, {h + 1} - lev) as oy
                from (select polygon_id, z * 4 + c as z, lev + 1 as lev from walk lateral view explode(array(0, 1, 2, 3)) t as c where rel in ('C', 'E') and lev < {max_depth}) k join {{es}} es on k.polygon_id = es.polygon_id) b)
            select polygon_id, z, lev, rel from walk where rel = 'B' or (rel in ('C', 'E') and lev = {max_depth})""",
            es=es,
            seeds=seeds,
        )
        return written(out, "walked")
    finally:
        spark.conf.set(limit, before)


def cells_of(cover: DataFrame, depth: int) -> DataFrame:
    """The cover expanded to cells of one depth."""
    fan = F.sequence(F.lit(0).cast("long"), shift_left(F.lit(1).cast("long"), (F.lit(depth) - F.col("lev")) * 2) - 1)
    return cover.withColumn("__c", F.explode(fan)).select("polygon_id", (shift_left(F.col("z"), (F.lit(depth) - F.col("lev")) * 2) + F.col("__c")).alias("z"), F.lit(depth).alias("lev"), "rel")


def merge_siblings(cover: DataFrame) -> DataFrame:
    """Four sibling B quadrants become their parent, as often as possible: makes covers of any fan-out comparable."""
    other, inside = cover.where("rel <> 'B'"), cover.where("rel = 'B'").select(*QUAD)
    out, lev = [other], (inside.agg(F.max("lev")).first()[0] or 0)
    for d in range(lev, 0, -1):
        here = inside.where(F.col("lev") == d).withColumn("up", ancestor(F.col("z"), F.lit(1)))
        full = here.groupBy("polygon_id", "up").agg(F.count(F.lit(1)).alias("n")).where("n = 4")
        out.append(here.join(full, ["polygon_id", "up"], "left_anti").select(*QUAD, F.lit("B").alias("rel")))
        inside = written(inside.where(F.col("lev") < d).unionByName(full.select("polygon_id", F.col("up").alias("z"), F.lit(d - 1).alias("lev"))), "merged")
    out.append(inside.select(*QUAD, F.lit("B").alias("rel")))
    whole = out[0]
    for d in out[1:]:
        whole = whole.unionByName(d)
    return whole
