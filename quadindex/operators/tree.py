"""The shared quadtree: nodes of all polygons' covers, ids on any node.

nodes: pos, lev, z, first_child, n_children, first_id, n_ids, in breadth order from the root (``root_first``) or with the
deepest level first (``leaf_first``). A node without ids (via node) has first_id = n_ids = -1; a node without children
has first_child = -1 and n_children = 0. ids: pos, polygon_id, rel; a node's ids are at first_id .. first_id + n_ids - 1.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from quadindex.functions.codes import shift_right
from quadindex.operators.primitives import exclusive_scan, exclusive_scans
from quadindex.session import written


@dataclass
class Tree:
    nodes: DataFrame
    ids: DataFrame
    levels: DataFrame


def _checked(cover: DataFrame) -> DataFrame:
    """Outside quadrants would make queries return polygons they miss."""
    return cover.where(F.col("rel").isin("B", "C", "E") & F.col("polygon_id").isNotNull())


def unique_quadrants(cover: DataFrame) -> DataFrame:
    return _checked(cover).groupBy("lev", "z").agg(F.count(F.lit(1)).alias("np"))


def id_offsets(uq: DataFrame) -> DataFrame:
    """Adds fp, the position of a quadrant's first id."""
    return exclusive_scan(uq, F.col("np"), "fp", ["lev", "z"])


def id_array(cover: DataFrame) -> DataFrame:
    """(pos, polygon_id, rel) by quadrant, ids sorted within one. A quadrant of very many ids lies in several ranges."""
    return exclusive_scan(_checked(cover).select("lev", "z", "polygon_id", "rel"), F.lit(1), "pos", ["lev", "z", "polygon_id", "rel"]).select("pos", "polygon_id", "rel")


def owned_ids(t: Tree, *cols: str) -> DataFrame:
    """cols of the id-carrying nodes, polygon_id and rel: a row for each id. The planner takes the exploded positions to be as
    few as the nodes and would broadcast them through the driver, so the join is hinted to a shuffle."""
    at = F.explode(F.sequence(F.col("first_id"), F.col("first_id") + F.col("n_ids") - 1))
    spans = t.nodes.where("n_ids > 0").select(*cols, at.alias("__at"))
    return spans.hint("merge").join(t.ids.withColumnRenamed("pos", "__at").hint("merge"), "__at").drop("__at")


def level_index(nodes: DataFrame, leaf_first: bool = False) -> DataFrame:
    """(lev, n_nodes, start_pos): a row for each level."""
    sizes = nodes.groupBy("lev").agg(F.count(F.lit(1)).alias("n_nodes"))
    order = F.desc("lev") if leaf_first else F.asc("lev")
    before = F.sum("n_nodes").over(Window.orderBy(order).rowsBetween(Window.unboundedPreceding, -1))
    return sizes.select("lev", "n_nodes", F.coalesce(before, F.lit(0)).alias("start_pos"))


def _closure(uq: DataFrame) -> DataFrame:
    """(lev, z, np, fp, n_children): each quadrant names its ancestors once, one aggregate makes the nodes, another the
    numbers of children."""
    up = uq.withColumn("d", F.explode(F.sequence(F.lit(0), F.col("lev"))))
    own = F.col("d") == F.col("lev")
    rows = up.select(F.col("d").alias("lev"), shift_right(F.col("z"), (F.col("lev") - F.col("d")) * 2).alias("z"), *[F.when(own, F.col(c)).otherwise(-1).alias(c) for c in ("np", "fp")])
    nodes = rows.groupBy("lev", "z").agg(F.max("np").alias("np"), F.max("fp").alias("fp"))
    kids = nodes.where("lev > 0").groupBy((F.col("lev") - 1).alias("lev"), shift_right(F.col("z"), F.lit(2)).alias("z")).agg(F.count(F.lit(1)).alias("n_children"))
    return nodes.join(kids, ["lev", "z"], "left").withColumn("n_children", F.coalesce("n_children", F.lit(0)))


def _loop(uq: DataFrame) -> DataFrame:
    """The same, bottom-up: parents of one level and the leaves of the next one up are merged, level by level."""
    uq = written(uq, "unique")
    deepest = uq.agg(F.max("lev")).first()[0]
    if deepest is None:
        return uq.withColumn("n_children", F.lit(0).cast("long"))
    here = uq.where(F.col("lev") == deepest).withColumn("n_children", F.lit(0).cast("long"))
    out = here
    for lev in range(deepest - 1, -1, -1):
        via = here.select(F.lit(lev).alias("lev"), shift_right(F.col("z"), F.lit(2)).alias("z"), F.lit(-1).cast("long").alias("np"), F.lit(-1).cast("long").alias("fp"), F.lit(1).cast("long").alias("n_children"))
        leaves = uq.where(F.col("lev") == lev).withColumn("n_children", F.lit(0).cast("long")).select(via.columns)
        merged = via.unionByName(leaves).groupBy("lev", "z").agg(F.max("np").alias("np"), F.max("fp").alias("fp"), F.sum("n_children").alias("n_children"))
        here = written(merged, "level")
        out = out.unionByName(here.select(out.columns))
    return out


def build_tree(cover: DataFrame, method: str = "closure", layout: str = "root_first", with_ids: bool = True) -> Tree:
    """method: ``closure`` (a constant number of shuffles) or ``loop`` (a small one for each level); the same tree.
    with_ids=False leaves the id columns and the id array out."""
    offsets = id_offsets(written(unique_quadrants(cover), "unique"))
    nodes = written((_closure if method == "closure" else _loop)(offsets), "nodes")
    leaf_first = layout == "leaf_first"
    levels = level_index(nodes, leaf_first)
    kids = levels.select((F.col("lev") - 1).alias("lev"), F.col("start_pos").alias("child_start"))
    first = exclusive_scans(nodes, {"rank": F.lit(1), "before": F.col("n_children")}, ["lev", "z"])
    # scans run over all levels; what lies before a level is the same for its first row, so it is taken off
    sums = nodes.groupBy("lev").agg(F.count(F.lit(1)).alias("n"), F.sum("n_children").alias("c"))
    over = Window.orderBy("lev").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("lev", F.coalesce(F.sum("n").over(over), F.lit(0)).alias("n0"), F.coalesce(F.sum("c").over(over), F.lit(0)).alias("c0"))
    rows = first.join(F.broadcast(levels), "lev").join(F.broadcast(kids), "lev", "left").join(F.broadcast(sums), "lev")
    none = F.col("n_children") == 0
    out = rows.select(
        (F.col("start_pos") + F.col("rank") - F.col("n0")).alias("pos"),
        "lev",
        "z",
        F.when(none, F.lit(-1)).otherwise(F.col("child_start") + F.col("before") - F.col("c0")).cast("long").alias("first_child"),
        F.col("n_children").cast("long").alias("n_children"),
        F.col("fp").cast("long").alias("first_id"),
        F.col("np").cast("long").alias("n_ids"),
    )
    if not with_ids:
        return Tree(out.drop("first_id", "n_ids"), id_array(cover).limit(0), levels)
    return Tree(out, id_array(cover), levels)


def save_tree(tree: Tree, path: str) -> None:
    """Nodes range-partitioned by (lev, z), so file statistics prune; ids by position."""
    tree.nodes.repartitionByRange("lev", "z").sortWithinPartitions("lev", "z").write.mode("overwrite").parquet(f"{path}/nodes")
    tree.ids.repartitionByRange("pos").sortWithinPartitions("pos").write.mode("overwrite").parquet(f"{path}/ids")
    tree.levels.write.mode("overwrite").parquet(f"{path}/levels")


def load_tree(spark, path: str) -> Tree:
    return Tree(*(spark.read.parquet(f"{path}/{n}") for n in ("nodes", "ids", "levels")))


def tree_per_layer(cover: DataFrame, layers: DataFrame) -> DataFrame:
    """Storage baseline, a tree for each layer: (layer_id, lev, z, np); via nodes have np = 0."""
    rows = _checked(cover).join(layers, "polygon_id").groupBy("layer_id", "lev", "z").agg(F.count(F.lit(1)).alias("np"))
    up = rows.withColumn("d", F.explode(F.sequence(F.lit(0), F.col("lev"))))
    own = F.when(F.col("d") == F.col("lev"), F.col("np")).otherwise(0)
    return up.groupBy("layer_id", F.col("d").alias("lev"), shift_right(F.col("z"), (F.col("lev") - F.col("d")) * 2).alias("z")).agg(F.max(own).alias("np"))


def tree_pushdown(cover: DataFrame) -> DataFrame:
    """Storage baseline, one classic tree with ids at leaves only: (lev, z, np). An inner node's ids move to the leaves
    below it, and siblings that are missing there are added as leaves."""
    uq = unique_quadrants(cover)
    nodes = _closure(id_offsets(uq)).select("lev", "z", "n_children", F.greatest("np", F.lit(0)).alias("np"))
    nodes = written(nodes, "pushdown")
    inner = nodes.where("n_children > 0").select("lev", "z")
    four = inner.select((F.col("lev") + 1).alias("lev"), F.explode(F.transform(F.array(*map(F.lit, range(4))), lambda c: F.col("z") * 4 + c)).alias("z"))
    held = nodes.select("lev", "z", "np")
    leaves = nodes.where("n_children = 0").select("lev", "z").unionByName(four.join(nodes.select("lev", "z"), ["lev", "z"], "left_anti")).distinct()
    up = leaves.withColumn("d", F.explode(F.sequence(F.lit(0), F.col("lev")))).withColumn("a", shift_right(F.col("z"), (F.col("lev") - F.col("d")) * 2))
    got = up.join(held.select(F.col("lev").alias("d"), F.col("z").alias("a"), "np"), ["d", "a"], "left").groupBy("lev", "z").agg(F.coalesce(F.sum("np"), F.lit(0)).alias("np"))
    # a leaf that only fills its parent up and gets no id isn't stored
    return got.where("np > 0").unionByName(inner.withColumn("np", F.lit(0).cast("long")))
