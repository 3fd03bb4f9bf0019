"""SQL functions of the lattice: temporary SQL functions that the optimizer inlines, and small table functions."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

def register_functions(spark: SparkSession) -> None:
    """quad_encode(x, y), quad_x(z), quad_y(z), quad_parent(z), quad_ancestor(z, up), quad_overlap(z1, l1, z2, l2); the
    table functions quad_split(z, lev), quad_ancestors(z, lev) and cover_window(xmin, ymin, xmax, ymax, max_depth)."""
    make = "create or replace temporary function"
    bits = range(16)
    spark.sql(f"{make} quad_encode(x bigint, y bigint) returns bigint return " + " | ".join(f"shiftleft(shiftright(x, {b}) & 1L, {2 * b}) | shiftleft(shiftright(y, {b}) & 1L, {2 * b + 1})" for b in bits))
    spark.sql(f"{make} quad_x(z bigint) returns bigint return " + " | ".join(f"shiftleft(shiftright(z, {2 * b}) & 1L, {b})" for b in bits))
    spark.sql(f"{make} quad_y(z bigint) returns bigint return " + " | ".join(f"shiftleft(shiftright(z, {2 * b + 1}) & 1L, {b})" for b in bits))
    spark.sql(f"{make} quad_ancestor(z bigint, up int) returns bigint return shiftright(z, 2 * up)")
    spark.sql(f"{make} quad_parent(z bigint) returns bigint return shiftright(z, 2)")
    spark.sql(f"{make} quad_overlap(z1 bigint, l1 int, z2 bigint, l2 int) returns boolean return shiftright(z1, 2 * (l1 - least(l1, l2))) = shiftright(z2, 2 * (l2 - least(l1, l2)))")
    spark.udtf.register("quad_split", QuadSplit)
    spark.udtf.register("quad_ancestors", QuadAncestors)
    spark.udtf.register("cover_window", CoverWindow)


@udtf(returnType="z: bigint, lev: int")
class QuadSplit:
    """The four children."""

    def eval(self, z: int, lev: int) -> Iterator[tuple[int, int]]:
        for c in range(4):
            yield 4 * z + c, lev + 1


@udtf(returnType="z: bigint, lev: int")
class QuadAncestors:
    """The quadrant and all above it."""

    def eval(self, z: int, lev: int) -> Iterator[tuple[int, int]]:
        for d in range(lev + 1):
            yield z >> 2 * (lev - d), d


@udtf(returnType="z: bigint, lev: int, rel: string")
class CoverWindow:
    """The cover of one window, as its decomposition as a polygon gives it."""

    def eval(self, xmin: int, ymin: int, xmax: int, ymax: int, max_depth: int) -> Iterator[tuple[int, int, str]]:
        cells = [(x // 2, y // 2) for x, y in ((xmin, ymin), (xmax, ymax))]
        lev = 16
        while any(a >> 16 - lev != b >> 16 - lev for a, b in zip(*cells, strict=True)):
            lev -= 1
        lev = min(lev, max_depth)
        qx, qy = (c >> 16 - lev for c in cells[0])
        if lev == max_depth:
            yield _code(qx, qy), lev, "C"
            return
        stack = [(2 * qx + i, 2 * qy + j, lev + 1) for i in (0, 1) for j in (0, 1)]
        while stack:
            qx, qy, lev = stack.pop()
            w = 1 << 17 - lev
            x0, y0, x1, y1 = qx * w, qy * w, (qx + 1) * w, (qy + 1) * w
            if x0 > xmax or x1 < xmin or y0 > ymax or y1 < ymin:
                continue
            if x0 > xmin and x1 < xmax and y0 > ymin and y1 < ymax:
                yield _code(qx, qy), lev, "B"
            elif lev == max_depth:
                yield _code(qx, qy), lev, "C"
            else:
                stack += [(2 * qx + i, 2 * qy + j, lev + 1) for i in (0, 1) for j in (0, 1)]


def _code(qx: int, qy: int) -> int:
    return sum((qx >> b & 1) << 2 * b | (qy >> b & 1) << 2 * b + 1 for b in range(16))
