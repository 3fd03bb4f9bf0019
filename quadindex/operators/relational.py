"""Relational operators that users of the index need and Spark lacks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, values: list[str], tie: str) -> DataFrame:
    """left with the values of the latest right row of the same key not after its time (ties: the largest ``tie``); null
    where there is none. Both sides are merged and the last right row is carried along: one shuffle, no range join."""
    packed = F.struct(*values)
    kind = right.select(packed.alias("v")).schema["v"].dataType
    a = left.withColumn("__v", F.lit(None).cast(kind)).withColumn("__side", F.lit(1)).withColumn("__tie", F.lit(None).cast(right.schema[tie].dataType))
    b = right.select(F.col(key), F.col(time), packed.alias("__v"), F.lit(0).alias("__side"), F.col(tie).alias("__tie"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(time, "__side", "__tie").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = both.withColumn("__last", F.last("__v", ignorenulls=True).over(w)).where("__side = 1")
    return out.select(*left.columns, *[F.col("__last")[v].alias(v) for v in values])
