"""Collection primitives as DataFrame operations.

Global scans never put all rows into one task: rows fall into buckets whose order agrees with the rows' order, bucket totals
are scanned (a small table), and each bucket is scanned on its own. Buckets are ranges of the rows' own order, of about equal
size however dense a region is, unless the caller names others.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quadindex.functions.codes import shift_right
from quadindex.session import written

#: Depth of the prefix that makes a bucket of a quadrant: at most 4 ** BUCKET_DEPTH buckets a level.
BUCKET_DEPTH = 4


def z_bucket(z: Column, lev: Column, k: int = BUCKET_DEPTH) -> Column:
    """Prefix of the code: monotone in z within a level."""
    return shift_right(z, F.greatest(lev - k, F.lit(0)) * 2)


def ranged(df: DataFrame, order: list[str]) -> DataFrame:
    """df, written, with __b0: the number of a range of the order. Ranges hold about as many rows as one another."""
    return written(df.repartitionByRange(*order).withColumn("__b0", F.spark_partition_id()), "ranged")


def exclusive_scans(df: DataFrame, values: dict[str, Column], order: list[str], bucket: list[Column] | None = None) -> DataFrame:
    """Adds, for each name in values, the sum of its value over all rows before, by order (a total key). bucket: columns
    whose order agrees with it."""
    names = [f"__b{i}" for i in range(len(bucket))] if bucket else ["__b0"]
    rows = df.withColumns(dict(zip(names, bucket, strict=True))) if bucket else ranged(df, order)
    rows = rows.withColumns({f"__v_{n}": v for n, v in values.items()})
    totals = rows.groupBy(*names).agg(*[F.sum(f"__v_{n}").alias(f"__t_{n}") for n in values])
    before = Window.orderBy(*names).rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select(*names, *[F.coalesce(F.sum(f"__t_{n}").over(before), F.lit(0)).alias(f"__base_{n}") for n in values])
    own = Window.partitionBy(*names).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumns({f"__own_{n}": F.coalesce(F.sum(f"__v_{n}").over(own), F.lit(0)) for n in values})
    out = rows.join(totals, names).withColumns({n: (F.col(f"__base_{n}") + F.col(f"__own_{n}")).cast("long") for n in values})
    return out.drop(*names, *[f"__{k}_{n}" for k in ("v", "own", "base") for n in values])


def exclusive_scan(df: DataFrame, value: Column, out: str, order: list[str], bucket: list[Column] | None = None) -> DataFrame:
    return exclusive_scans(df, {out: value}, order, bucket)


def max_scan(df: DataFrame, value: str, out: str, order: list[str], bucket: list[Column] | None = None) -> DataFrame:
    """Adds the largest value up to each row: fills the gaps that a scatter leaves."""
    names = [f"__b{i}" for i in range(len(bucket))] if bucket else ["__b0"]
    rows = df.withColumns(dict(zip(names, bucket, strict=True))) if bucket else ranged(df, order)
    tops = rows.groupBy(*names).agg(F.max(value).alias("__t"))
    tops = tops.select(*names, F.max("__t").over(Window.orderBy(*names).rowsBetween(Window.unboundedPreceding, -1)).alias("__base"))
    own = F.max(value).over(Window.partitionBy(*names).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
    rows = rows.withColumn("__own", own)
    return rows.join(tops, names).withColumn(out, F.greatest("__base", "__own")).drop(*names, "__own", "__base")


def scatter(values: DataFrame, size: int, pos: str = "pos", value: str = "value") -> DataFrame:
    """(pos, value) for every position below size; positions that nothing was written to are null."""
    spark = values.sparkSession
    return spark.range(size).withColumnRenamed("id", pos).join(values.select(pos, value), pos, "left")


def gather(wanted: DataFrame, values: DataFrame, pos: str = "pos") -> DataFrame:
    """Rows of values at the wanted positions."""
    return wanted.join(values, pos)


def stable_sort(df: DataFrame, key: str, seq: str, parts: int | None = None) -> DataFrame:
    """Sorted by key, then by the position before; range partitions, so the order is global."""
    out = df.repartitionByRange(parts, key, seq) if parts else df.repartitionByRange(key, seq)
    return out.sortWithinPartitions(key, seq)


def reduce_by_key(df: DataFrame, keys: list[str], **aggs: Column) -> DataFrame:
    return df.groupBy(*keys).agg(*[c.alias(n) for n, c in aggs.items()])


def partition_by(df: DataFrame, cond: Column) -> tuple[DataFrame, DataFrame]:
    """Rows that hold and rows that don't (or are null): two filters instead of a sort by status."""
    hold = F.coalesce(cond, F.lit(False))
    return df.where(hold), df.where(~hold)


def expand(df: DataFrame, first: str, count: str, out: str = "pos") -> DataFrame:
    """count rows for each row, out running from first; rows of count 0 go."""
    some = df.where(F.col(count) > 0)
    return some.withColumn(out, F.explode(F.sequence(F.col(first), F.col(first) + F.col(count) - 1)))
