"""Helpers shared by the training-data operators."""

from __future__ import annotations

import atexit
import math
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Java regex of a word: a run of anything but space and the control characters 9 to 13.
WORD = r"[^\x20\x09-\x0D]+"
RID = "__rid"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names. A temporary one only where that is unset and all runs on one
    machine; elsewhere executors couldn't see it, so that is an error."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="shared-"))
        root = spark.sparkContext.getCheckpointDir()
    return root


#: Paths written and not deleted yet, with the session that wrote them.
_LIVE: dict[str, SparkSession] = {}


def _delete(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _delete_all() -> None:
    for path, spark in _LIVE.items():
        if spark.sparkContext._jsc is not None:
            try:
                _delete(spark, path)
            except Exception:  # noqa: BLE001  the gateway is closing; the folder's owner clears it
                pass


class Written:
    """A DataFrame written as Parquet into the shared folder and read again: short lineage, survives lost executors."""

    def __init__(self, df: DataFrame, tag: str):
        spark = df.sparkSession
        self.spark, self.path = spark, f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
        schema = df.schema
        _LIVE[self.path] = spark
        df.write.option("compression", "zstd").parquet(self.path)
        self.df = spark.read.schema(schema).parquet(self.path)

    def drop(self) -> None:
        if _LIVE.pop(self.path, None) is not None:
            _delete(self.spark, self.path)


class Scratch:
    """Written tables that are deleted together as soon as nothing reads them any more.

    Spark deletes the shuffle files of a finished job once the driver's JVM has collected what refers to them, which a
    driver with memory to spare may not do for long. With ``release`` it is asked to after every table.
    """

    def __init__(self, release: bool = False) -> None:
        self.tables: list[Written] = []
        self.release = release

    def __call__(self, df: DataFrame, tag: str) -> DataFrame:
        self.tables.append(Written(df, tag))
        if self.release:
            df.sparkSession.sparkContext._jvm.System.gc()
        return self.tables[-1].df

    def clear(self) -> None:
        for t in self.tables:
            t.drop()
        self.tables = []


def written(df: DataFrame, tag: str) -> DataFrame:
    return Written(df, tag).df


def repeatable(docs: DataFrame) -> DataFrame:
    """docs, written first if rows or their order could change between jobs (random expressions, exchanges, Python)."""
    plan = docs._jdf.queryExecution()
    if not plan.optimizedPlan().deterministic() or any(x in plan.executedPlan().toString() for x in ("Exchange", "MapIn", "FlatMap", "Python")):
        docs = written(docs, "rows")
    return docs


def with_rid(docs: DataFrame, name: str = RID) -> DataFrame:
    """Adds a row number that is the same in every job over the same files."""
    return repeatable(docs).withColumn(name, F.monotonically_increasing_id())


DOC = "__doc"


def wrapped(docs: DataFrame) -> DataFrame:
    """(__rid, __doc): each row as a struct, so that no name of the input can meet a name of an operator."""
    docs = repeatable(docs)
    return docs.select(F.monotonically_increasing_id().alias(RID), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(DOC))


def unwrapped(docs: DataFrame, **new: Column) -> list[Column]:
    """The input's columns out of their struct; new replaces columns of its names."""
    return [new[c].alias(c) if c in new else F.col(f"{DOC}.`{c}`") for c in docs.columns]


def text_or_empty(docs: DataFrame, name: str = "text") -> Column:
    return F.coalesce(docs[name].cast("string"), F.lit(""))


def id_remainder(doc_id: Column, m: int) -> Column:
    """crc32 of the id as text, modulo m; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))), F.lit(m))


def key_blocks(n: int, max_bits: int, spare: int = 3) -> int:
    """Into how many blocks to cut 64 bits so that the keys (all blocks but max_bits) have spare bits more than n
    needs: keys stay short of chance meetings at any size. Any number of blocks above max_bits gives the same links."""
    wanted = math.log2(max(2, n)) + spare
    blocks = max_bits + 2
    while blocks < 12 and 64 * (blocks - max_bits) / blocks < wanted:
        blocks += 1
    return blocks
