"""Connected components of an edge table by alternating large-star and small-star steps.

Only DataFrame operations; every step is a grouped minimum (combined on the map side) and an equi-join that
adaptive execution can split where one node has very many edges. Each round is written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadindex.llm.common import Scratch, Written


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """edges (a, b), a > b. Large: every larger neighbour of a node joins the node's least neighbour. Small: every
    smaller one, and the node itself, does."""
    if large:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy(F.col("a").alias("n")).agg(F.min("b").alias("m")).select("n", F.least("n", "m").alias("m"))
        linked = edges.join(least, edges.b == least.n).select(F.col("a").alias("x"), "m")
        # the larger end of an edge has the smaller end, and so its least neighbour, below it
        own = least.select(F.col("n").alias("x"), "m")
        out = linked.unionByName(own)
    else:
        least = edges.groupBy(F.col("a").alias("n")).agg(F.min("b").alias("m"))
        linked = edges.join(least, edges.a == least.n).select(F.col("b").alias("x"), "m")
        out = linked.unionByName(least.select(F.col("n").alias("x"), "m"))
    return out.where("x <> m").select(F.greatest("x", "m").alias("a"), F.least("x", "m").alias("b")).distinct()


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", scratch: Scratch | None = None) -> DataFrame:
    """(node, component) of every node on an edge between two different nodes; component is the least node reachable.

    Nulls and loops link nothing; repeated edges count once; no edges: no rows. scratch owns what the result reads.
    """
    pairs = edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b")
    pairs = pairs.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    now = Written(pairs, "edges")

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())

    seen = mark(now.df)
    while seen[0]:
        new = Written(_star(_star(now.df, large=True), large=False), "edges")
        now.drop()
        now, before, seen = new, seen, mark(new.df)
        if before == seen:
            break
    if scratch is not None:
        scratch.tables.append(now)
    stars = now.df
    return stars.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(stars.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
