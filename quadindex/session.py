"""Session helpers: tables written to the shared folder, and what is derived once from an input directory."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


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
    """A DataFrame written as Parquet to the shared folder and read again: the lineage is cut, lost executors do no harm."""

    def __init__(self, df: DataFrame, tag: str):
        self.spark = df.sparkSession
        self.path = f"{shared_dir(self.spark)}/{tag}-{uuid.uuid4().hex}"
        schema = df.schema
        _LIVE[self.path] = self.spark
        df.write.parquet(self.path)
        self.df = self.spark.read.schema(schema).parquet(self.path)

    def drop(self) -> None:
        if _LIVE.pop(self.path, None) is not None:
            _delete(self.spark, self.path)


def written(df: DataFrame, tag: str) -> DataFrame:
    """df, written and read again, until the interpreter ends."""
    return Written(df, tag).df


_KEPT: dict[tuple, DataFrame] = {}
#: Paths of what is in _KEPT.
_KEPT_PATHS: set[str] = set()


def alone(make: Callable[[], DataFrame], tag: str) -> Written:
    """The written result of make(); what make wrote on its way is deleted, unless it is kept for the application. Nothing
    but the result may read it."""
    before = set(_LIVE)
    out = Written(make(), tag)
    for path in set(_LIVE) - before - _KEPT_PATHS - {out.path}:
        _delete(_LIVE.pop(path), path)
    return out


def once(spark: SparkSession, sf_dir: str, what: tuple, make: Callable[[], DataFrame], only: bool = False) -> DataFrame:
    """The written result of make(), made once for an application, an input directory and a description. only: nothing else
    reads what make writes on its way, which is deleted."""
    key = (spark.sparkContext.applicationId, sf_dir, *what)
    if key not in _KEPT:
        tag = "-".join(str(w) for w in what).replace("/", "_")[:60]
        table = alone(make, tag) if only else Written(make(), tag)
        _KEPT_PATHS.add(table.path)
        _KEPT[key] = table.df
    return _KEPT[key]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
