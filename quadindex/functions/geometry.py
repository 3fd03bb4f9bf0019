"""Exact integer predicates between edges, points and closed squares, as SQL expression text.

Edges have columns x1, y1, x2, y2; the names of a square's or a point's columns are given. Text keeps the plans in
whole-stage code and lets the recursive-SQL variant use the same definitions.
"""

from __future__ import annotations


def touches(ox: str, oy: str, w: str) -> str:
    """The edge touches the closed square with lower-left corner (ox, oy) and side w: their bounds meet, and the corners
    don't all lie strictly on one side of the edge's line. The side of the other corners is the first one's, shifted."""
    side = f"((x2 - x1) * ({oy} - y1) - (y2 - y1) * ({ox} - x1))"
    shifts = f"(y1 - y2) * {w}", f"(x2 - x1) * {w}"
    low, high = (f"{side} + " + " + ".join(f"{f}({s}, 0)" for s in shifts) for f in ("least", "greatest"))
    return f"(least(x1, x2) <= {ox} + {w} and greatest(x1, x2) >= {ox} and least(y1, y2) <= {oy} + {w} and greatest(y1, y2) >= {oy} and {low} <= 0 and {high} >= 0)"


def _way(a: str, b: str) -> str:
    return f"(case when {b} > {a} then 1 else -1 end)"


def crosses_ray(px: str, py: str) -> str:
    """A ray from the point to the right crosses the edge (half open in y, strictly right)."""
    return f"((y1 > {py}) <> (y2 > {py}) and (({py} - y1) * (x2 - x1) - ({px} - x1) * (y2 - y1)) * {_way('y1', 'y2')} > 0)"


def crosses_upright(px: str, py: str, rise: str) -> str:
    """The edge crosses the line just right of px between the heights just above py and just above py + rise. An edge
    that passes exactly through an end is placed by its slope."""

    def above(y: str) -> str:
        height = f"(((y1 - {y}) * (x2 - x1) + (y2 - y1) * ({px} - x1)) * {_way('x1', 'x2')})"
        return f"({height} > 0 or ({height} = 0 and (y2 - y1) * {_way('x1', 'x2')} > 0))"

    return f"((x1 > {px}) <> (x2 > {px}) and {above(py)} and not {above(f'({py} + {rise})')})"


def corner_change(px: str, py: str, right: str, up: str) -> str:
    """1 if the edge lies between the square's corner (px, py) and the corner right and up of it, else 0: what it
    adds to the parity when the corner moves there."""
    moved = f"({px} + {right})"
    level = f"({crosses_ray(px, py)} <> {crosses_ray(moved, py)})"
    rise = f"({up} > 0 and {crosses_upright(moved, py, up)})"
    return f"(case when {level} <> {rise} then 1 else 0 end)"


def box_overlaps(a: tuple[str, str, str, str], b: tuple[str, str, str, str], closed: bool = True) -> str:
    op = "<=" if closed else "<"
    return f"({a[0]} {op} {b[2]} and {b[0]} {op} {a[2]} and {a[1]} {op} {b[3]} and {b[1]} {op} {a[3]})"
