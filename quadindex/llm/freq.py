"""Frequency tables of strings, and their split into a bounded head (broadcast) and a tail (joined)."""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: A task's counter is emitted when it has so many entries; the shuffle adds the parts up.
FLUSH = 1 << 19
#: Most entries of a head: what is broadcast doesn't grow with the data.
HEAD = 1 << 18


def frequencies(texts: DataFrame, split: Callable[[str], Iterable[str]]) -> DataFrame:
    """(s, n): how often each string that split() gives occurs in all texts (first column)."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter[str] = Counter()

        def out() -> pa.RecordBatch:
            b = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["s", "n"])
            counts.clear()
            return b

        for batch in it:
            for x in batch.column(0):
                counts.update(split(x.as_py()))
                if len(counts) >= FLUSH:
                    yield out()
        if counts:
            yield out()

    return texts.mapInArrow(run, "s string, n long").groupBy("s").agg(F.sum("n").alias("n"))


def tails(counts: list[Counter[str]]) -> pa.Array:
    """A list of (s, n) for each counter, as array<struct<s: string, n: int>>."""
    offsets = np.concatenate(([0], np.cumsum([len(c) for c in counts]))).astype(np.int32)
    s = pa.array([x for c in counts for x in c], pa.string())
    n = pa.array([x for c in counts for x in c.values()], pa.int32())
    return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.StructArray.from_arrays([s, n], names=["s", "n"]))


def head(table: DataFrame, n: str = "n", bound: int = HEAD) -> DataFrame:
    """The most frequent rows: all those above a frequency, chosen so that there are at most ``bound``.
    A histogram of a few hundred classes of frequencies decides; nothing is sorted."""
    step = F.floor(F.log2(F.col(n).cast("double")) * 16).cast("int")
    sizes = sorted(((r[0], r[1]) for r in table.groupBy(step.alias("k")).count().collect()), reverse=True)
    total, least = 0, math.inf
    for k, size in sizes:
        if (total := total + size) > bound:
            break
        least = k
    return table.where(step >= F.lit(least if least != math.inf else (1 << 30)))
