"""Text formats of polygons and quadrants: WKT and GeoJSON, in and out.

Readers take polygons and multi-polygons with integer or decimal coordinates. Rings of all parts are numbered through; the
first ring of a part is an outer one. With an extent, coordinates are snapped to the lattice, the only lossy step; without
one they must be lattice units. Shapes that can't be read are not dropped: ``shapes`` names their problem, and
``quarantine`` gives them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quadindex.functions.codes import quadrant_box
from quadindex.sources.model import UNITS, snap_to_lattice


def rings_of(edges: DataFrame) -> DataFrame:
    """(polygon_id, rings array<struct<ring_id, is_hole, vertices array<struct<x, y>>>>), vertices in ring order."""
    rings = edges.groupBy("polygon_id", "ring_id", "is_hole").agg(F.transform(F.sort_array(F.collect_list(F.struct("edge_no", "x1", "y1"))), lambda v: F.struct(v["x1"].alias("x"), v["y1"].alias("y"))).alias("vertices"))
    return rings.groupBy("polygon_id").agg(F.sort_array(F.collect_list(F.struct("ring_id", "is_hole", "vertices"))).alias("rings"))


def _pairs(vertices, between: str, before: str = "", after: str = ""):
    closed = F.concat(vertices, F.slice(vertices, 1, 1))
    return F.array_join(F.transform(closed, lambda v: F.concat(F.lit(before), v["x"].cast("string"), F.lit(between), v["y"].cast("string"), F.lit(after))), ",")


def to_wkt(edges: DataFrame) -> DataFrame:
    rings = F.array_join(F.transform("rings", lambda r: F.concat(F.lit("("), _pairs(r["vertices"], " "), F.lit(")"))), ",")
    return rings_of(edges).select("polygon_id", F.concat(F.lit("POLYGON("), rings, F.lit(")")).alias("wkt"))


def to_geojson(edges: DataFrame) -> DataFrame:
    rings = F.array_join(F.transform("rings", lambda r: F.concat(F.lit("["), _pairs(r["vertices"], ",", "[", "]"), F.lit("]"))), ",")
    return rings_of(edges).select("polygon_id", F.concat(F.lit('{"type":"Polygon","coordinates":['), rings, F.lit("]}")).alias("geojson"))


_RINGS = "array<struct<part:int,points:array<array<double>>>>"
_NUMBER = r"[-+]?(?:[0-9]+[.]?[0-9]*|[.][0-9]+)(?:[eE][-+]?[0-9]+)?"


def _well_formed(text):
    """Numbers become n, points p; then lists shrink to their first member, and one shape is left."""
    shape = F.regexp_replace(text, _NUMBER, "n")
    for was, now in (("n n n", "p"), ("n n", "p"), (" ", ""), (",p", ""), (",(p)", ""), (",((p))", "")):
        shape = F.replace(shape, F.lit(was), F.lit(now))
    return shape.isin("POLYGON((p))", "MULTIPOLYGON(((p)))")


def _wkt_rings(column: str):
    """rings of well-formed text, else null."""
    text = F.trim(F.regexp_replace(F.upper(F.col(column)), r"\s+", " "))
    body = F.regexp_replace(F.regexp_replace(text, r"^(MULTI)?POLYGON", ""), r"[() ]*\)[() ]*,[() ]*\([() ]*\([() ]*", ";")  # between parts
    body = F.regexp_replace(body, r"[ ]*\)[ ]*,[ ]*\([ ]*", "|")  # between rings
    body = F.regexp_replace(body, r"[()]", "")

    def ring(t, part):
        return F.struct(part.cast("int").alias("part"), F.transform(F.split(t, ","), lambda p: F.transform(F.split(F.trim(p), " +"), lambda v: v.try_cast("double"))).alias("points"))

    parts = F.transform(F.split(body, ";"), lambda t, i: F.transform(F.split(t, r"\|"), lambda r: ring(r, i)))
    return F.when(_well_formed(text), F.flatten(parts).cast(_RINGS))


def _geojson_rings(column: str):
    kind, where = F.get_json_object(column, "$.type"), F.get_json_object(column, "$.coordinates")

    def rings(part, i):
        return F.transform(part, lambda r: F.struct(i.cast("int").alias("part"), r.alias("points")))

    one = rings(F.from_json(where, "array<array<array<double>>>"), F.lit(0))
    many = F.flatten(F.transform(F.from_json(where, "array<array<array<array<double>>>>"), rings))
    return F.when(kind == "Polygon", one).when(kind == "MultiPolygon", many).cast(_RINGS)


def shapes(table: DataFrame, column: str = "wkt", kind: str = "wkt", extent: tuple[float, float, float, float] | None = None) -> DataFrame:
    """(polygon_id, rings array<struct<part, points>>, problem) of every row of (polygon_id, text); problem is null where
    the shape can be used."""
    rings = {"wkt": _wkt_rings, "geojson": _geojson_rings}[kind](column)
    points = F.flatten(F.transform("rings", lambda r: r["points"]))

    def outside(p):
        if extent:
            return ~(p[0].between(extent[0], extent[2]) & p[1].between(extent[1], extent[3]))
        return (p[0] != F.floor(p[0])) | (p[1] != F.floor(p[1])) | ~p[0].between(0, UNITS) | ~p[1].between(0, UNITS)

    problem = (
        F.when(F.col("polygon_id").isNull(), "no id")
        .when(F.col("rings").isNull() | F.exists("rings", lambda r: r["points"].isNull() | F.exists(r["points"], lambda p: F.coalesce(F.size(p) < 2, F.lit(True)))), "not a polygon")
        .when(F.exists(points, lambda p: p[0].isNull() | p[1].isNull() | F.isnan(p[0]) | F.isnan(p[1])), "not a number")
        .when((F.size("rings") == 0) | F.exists("rings", lambda r: F.size(r["points"]) < 4), "few points")
        .when(F.exists("rings", lambda r: (r["points"][0][0] != F.element_at(r["points"], -1)[0]) | (r["points"][0][1] != F.element_at(r["points"], -1)[1])), "not closed")
        .when(F.exists(points, outside), "outside the extent" if extent else "not on the lattice")
    )
    return table.select("polygon_id", rings.alias("rings")).withColumn("problem", problem)


def quarantine(table: DataFrame, column: str = "wkt", kind: str = "wkt", extent: tuple[float, float, float, float] | None = None) -> DataFrame:
    """(polygon_id, problem) of the shapes that the readers leave out."""
    return shapes(table, column, kind, extent).where("problem is not null").select("polygon_id", "problem")


def _edges(shaped: DataFrame, extent: tuple[float, float, float, float] | None) -> DataFrame:
    good = shaped.where("problem is null").select("polygon_id", F.posexplode(F.transform("rings", lambda r, i: F.struct(r["points"].alias("points"), (i > 0).alias("later"), r["part"].alias("part"), F.when(i > 0, F.col("rings")[i - 1]["part"] == r["part"]).otherwise(False).alias("is_hole")))).alias("ring_id", "r"))
    points = good.select("polygon_id", "ring_id", "r.is_hole", F.posexplode("r.points").alias("edge_no", "p"))
    x, y = snap_to_lattice(F.col("p")[0], F.col("p")[1], extent) if extent else (F.col("p")[0].cast("long"), F.col("p")[1].cast("long"))
    points = points.select("polygon_id", "ring_id", "is_hole", F.col("edge_no").cast("long").alias("edge_no"), x.alias("x1"), y.alias("y1"))
    w = Window.partitionBy("polygon_id", "ring_id").orderBy("edge_no")
    rows = points.withColumn("x2", F.lead("x1").over(w)).withColumn("y2", F.lead("y1").over(w))
    return rows.where("x2 is not null and (x1 <> x2 or y1 <> y2)").select("polygon_id", "ring_id", "is_hole", "edge_no", "x1", "y1", "x2", "y2")


def read_wkt(table: DataFrame, column: str = "wkt", extent: tuple[float, float, float, float] | None = None) -> DataFrame:
    """Edges out of (polygon_id, wkt)."""
    return _edges(shapes(table, column, "wkt", extent), extent)


def read_geojson(table: DataFrame, column: str = "geojson", extent: tuple[float, float, float, float] | None = None) -> DataFrame:
    """Edges out of (polygon_id, geojson)."""
    return _edges(shapes(table, column, "geojson", extent), extent)


def read_wkt_lines(spark: SparkSession, path: str) -> DataFrame:
    """Edges out of text lines ``polygon_id<TAB>WKT``."""
    lines = spark.read.text(path)
    parts = F.split("value", "\t")
    return read_wkt(lines.select(parts[0].cast("long").alias("polygon_id"), parts[1].alias("wkt")))


def quadrants_to_wkt(cover: DataFrame) -> DataFrame:
    x0, y0, x1, y1 = (c.cast("string") for c in quadrant_box(F.col("z"), F.col("lev")))
    corner = [F.concat(a, F.lit(" "), b) for a, b in ((x0, y0), (x1, y0), (x1, y1), (x0, y1), (x0, y0))]
    return cover.withColumn("wkt", F.concat(F.lit("POLYGON(("), F.concat_ws(",", *corner), F.lit("))")))


def write_cover(cover: DataFrame, path: str) -> None:
    """Parquet, a folder for each level, sorted by code: readers prune levels and ranges."""
    cover.repartitionByRange("lev", "z").sortWithinPartitions("lev", "z").write.mode("overwrite").partitionBy("lev").parquet(path)


def validate_rings(vertices: DataFrame) -> DataFrame:
    """(polygon_id, ring_id, n_vertices, problem) of every ring of (polygon_id, ring_id, is_hole, x, y): fewer than three
    vertices, no extent on an axis, a hole that sticks out of the outer ring's bounds, no id; null if none."""
    rings = vertices.groupBy("polygon_id", "ring_id", "is_hole").agg(F.count(F.lit(1)).alias("n_vertices"), *[f(c).alias(f"{n}{c}") for c in "xy" for n, f in (("lo", F.min), ("hi", F.max))])
    outer = rings.where("not is_hole").select("polygon_id", *[F.col(c).alias(f"o{c}") for c in ("lox", "hix", "loy", "hiy")])
    rows = rings.join(outer, "polygon_id", "left")
    problem = (
        F.when(F.col("polygon_id").isNull(), "no id")
        .when(F.col("n_vertices") < 3, "few vertices")
        .when((F.col("lox") == F.col("hix")) | (F.col("loy") == F.col("hiy")), "no extent")
        .when(F.col("is_hole") & ~F.expr("lox > olox and hix < ohix and loy > oloy and hiy < ohiy"), "hole outside")
    )
    return rows.select("polygon_id", "ring_id", "n_vertices", problem.alias("problem"))
