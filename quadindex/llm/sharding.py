"""Two-pass external shuffle of documents into shards.

Pass 1 scatters every row by seeded hashes: the id and the number of shards decide the shard (highest random weight, so
one more shard takes rows only into itself), and a hash of id and row number decides one of the shard's buckets; there
are as many buckets as make each fit into memory. Pass 2 loads one bucket at a time, puts it into an order that doesn't
depend on the network, and shuffles it by Fisher-Yates with a seed of its own. A row's slot is its bucket's offset in the
shard plus its place in the bucket, so slots are gapless from 0.

Defined cases: a null text has no bytes (size 16); a null id hashes like any other value; repeated rows and ids are
spread over the buckets of their one shard, and ties of their hashes go by the row's number; a very long text makes its
bucket longer; an empty table gives an empty result; all columns are kept but those named shard and slot, which are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quadindex.llm.common import DOC, RID, wrapped

#: Bytes of a task of the second pass: several buckets.
TASK_BYTES = 128 << 20


def shard_of(key: Column, n_shards: int, seed: int) -> Column:
    """Law ``key``: the shard whose seeded hash with the key is highest."""
    ranked = F.transform(F.sequence(F.lit(0), F.lit(n_shards - 1)), lambda s: F.struct(F.xxhash64(key, s, F.lit(seed)).alias("w"), s.alias("s")))
    return F.array_max(ranked)["s"]


def row_size(docs: DataFrame) -> Column:
    return F.coalesce(F.octet_length(docs["text"]), F.lit(0)).cast("long") + 16


def _dealt(docs: DataFrame, n_shards: int, seed: int, bucket_bytes: int) -> DataFrame:
    """(__doc, shard, bucket, slot) of every row."""
    rows = wrapped(docs)
    doc_id = F.col(f"{DOC}.doc_id")
    total = rows.agg(F.sum(F.coalesce(F.octet_length(f"{DOC}.text"), F.lit(0)).cast("long") + 16)).first()[0] or 0
    n_buckets = max(1, -(-total // (n_shards * bucket_bytes)))
    dealt = rows.withColumn("shard", shard_of(doc_id, n_shards, seed)).withColumn("order", F.xxhash64(doc_id, RID, F.lit(seed)))
    dealt = dealt.withColumn("bucket", F.pmod("order", F.lit(n_buckets)).cast("int")).withColumn("order", F.xxhash64("order", F.lit(seed)))
    sizes = dealt.groupBy("shard", "bucket").agg(F.count(F.lit(1)).alias("n"))
    before = F.sum("n").over(Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))
    sizes = sizes.select("shard", "bucket", F.coalesce(before, F.lit(0)).alias("base"))

    def fisher_yates(key: tuple, t: pa.Table) -> pa.Table:
        shard, bucket = (k.as_py() for k in key)
        order = np.lexsort((t.column(RID).to_numpy(), t.column("order").to_numpy()))
        order = order[np.random.default_rng([seed, shard, bucket]).permutation(len(order))]
        t = t.take(pa.array(order))
        place = pa.array(np.arange(len(order), dtype=np.int64))
        return t.select([DOC, "shard", "bucket"]).append_column("place", place)

    schema = dealt.select(DOC, "shard", "bucket", F.lit(0).cast("long").alias("place")).schema
    tasks = max(1, min(n_shards * n_buckets, -(-total // TASK_BYTES)))
    spread = dealt.repartition(tasks, "shard", "bucket") if tasks > int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) else dealt
    mixed = spread.groupBy("shard", "bucket").applyInArrow(fisher_yates, schema)
    return mixed.join(sizes, ["shard", "bucket"]).select(DOC, "shard", "bucket", (F.col("base") + F.col("place")).alias("slot"))


def shuffle_into_shards(docs: DataFrame, n_shards: int, seed: int = 20, bucket_bytes: int = 16 << 20) -> DataFrame:
    """docs with shard int and slot long added; a bucket has about bucket_bytes at most."""
    kept = [F.col(f"{DOC}.`{c}`") for c in docs.columns if c not in ("shard", "slot")]
    return _dealt(docs, n_shards, seed, bucket_bytes).select(*kept, "shard", "slot")


def write_shards(docs: DataFrame, path: str, n_shards: int, seed: int = 20, bucket_bytes: int = 16 << 20) -> None:
    """One folder for each shard and bucket, written by one task in the order of slot: buckets in order are the shard."""
    kept = [F.col(f"{DOC}.`{c}`") for c in docs.columns if c not in ("shard", "slot", "bucket")]
    out = _dealt(docs, n_shards, seed, bucket_bytes).select(*kept, "shard", "bucket", "slot")
    out.repartition("shard", "bucket").sortWithinPartitions("shard", "bucket", "slot").write.partitionBy("shard", "bucket").parquet(path)
