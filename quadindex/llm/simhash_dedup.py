"""Near-duplicate documents by SimHash fingerprints, found with pivot distance tables.

Fingerprint: ASCII-lower-cased words, ``width``-word shingles (repeats included), XXH64 with seed 42 of each; a bit is
set where over half of the hashes have it. A text of fewer words is one shingle; a text without words (or a null text)
has fingerprint zero and is linked like any other.

Linking, exact for any data: two fingerprints that differ in at most ``max_bits`` bits agree on at least
``blocks - max_bits`` of ``blocks`` bit blocks, so every such pair meets under one of the keys made of that many
blocks. Under a key, the table of Hamming distances to reference fingerprints (pivots) discards each pair whose
coordinates differ by more than ``max_bits`` somewhere (triangle inequality); the Hamming distance of the survivors is
verified. Equal fingerprints are one class from the start. A key with more than ``MAX_GROUP`` classes is dealt out over
pairs of chunks, so that no task gets more than two chunks, and within a task a breadth-first search that takes visited
classes away emits a spanning star for each linked set instead of all pairs.

Defined cases: null ids are kept (and are nobody's smallest id unless a group has no other); repeated rows are rows of
one class; of ties for the smallest id the first row is kept; texts are read whole, however long; an empty table gives an
empty result; other columns are ignored by ``near_duplicates`` and kept, whatever their names, by ``drop_near_duplicates``.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadindex.llm.common import DOC, RID, Scratch, key_blocks, unwrapped, wrapped, written
from quadindex.llm.components import connected_components

MAX_GROUP = 4096
N_PIVOTS = 16


def fingerprint(text: str, width: int = 4, seed: int = 42) -> int:
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    if len(words) <= width:
        return xxhash.xxh64_intdigest(b" ".join(words), seed)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    digest = xxhash.xxh64_intdigest
    votes, n = np.zeros(64, np.int64), len(words) - width + 1
    first, last = starts[:n].tolist(), ends[width - 1 :].tolist()
    for at in range(0, n, 1 << 16):
        h = np.array([digest(line[i:j], seed) for i, j in zip(first[at : at + (1 << 16)], last[at : at + (1 << 16)], strict=True)], dtype=">u8")
        votes += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(votes * 2 > n).tobytes(), "big")


def fingerprints(rows: DataFrame, width: int = 4) -> DataFrame:
    """(__rid, doc_id, fp) of wrapped rows: fp is the fingerprint as a signed long."""
    rows = rows.select(RID, F.col(f"{DOC}.doc_id").alias("doc_id"), F.coalesce(F.col(f"{DOC}.text").cast("string"), F.lit("")).alias("text"))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in it:
            fp = np.array([fingerprint(x, width) for x in b.column(2).to_pylist()], dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(fp)], names=[RID, "doc_id", "fp"])

    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"{RID} long, doc_id {kind}, fp long")


def _block_keys(blocks: int, agree: int) -> list[int]:
    """Bit masks, one for each choice of the blocks that have to agree."""
    cuts = [64 * i // blocks for i in range(blocks + 1)]
    each = [((1 << (hi - lo)) - 1) << lo for lo, hi in zip(cuts, cuts[1:], strict=False)]
    masks = [sum(c) for c in combinations(each, agree)]
    return [m - (1 << 64) if m >= 1 << 63 else m for m in masks]


def pivots(n: int = N_PIVOTS) -> np.ndarray:
    """Reference fingerprints: seeded hashes, so every task has the same ones."""
    return np.array([xxhash.xxh64_intdigest(b"pivot %d" % i, 7) for i in range(n)], dtype=np.uint64)


def _table(fp: np.ndarray, refs: np.ndarray) -> np.ndarray:
    return np.stack([np.bitwise_count(fp ^ r) for r in refs]).astype(np.int8)


def linked_sets(fp: np.ndarray, max_bits: int, refs: np.ndarray) -> list[tuple[int, int]]:
    """A spanning star (centre, member) of positions for each set of linked fingerprints."""
    table, left, edges = _table(fp, refs), np.arange(len(fp)), []
    while len(left):
        centre, queue, left = left[0], [left[0]], left[1:]
        while queue and len(left):
            x = queue.pop()
            near = left
            for row in table:
                near = near[np.abs(row[near] - row[x]) <= max_bits]
            near = near[np.bitwise_count(fp[near] ^ fp[x]) <= max_bits]
            if len(near):
                edges += [(int(centre), int(y)) for y in near]
                queue += near.tolist()
                left = np.setdiff1d(left, near, assume_unique=True)
    return edges


def _links(max_bits: int):
    """Over rows (key, part, fp), sorted: the links under each (key, part)."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        refs, empty = pivots(), np.empty(0, np.int64)
        rest: tuple[np.ndarray, ...] = (empty, empty, empty, empty)

        def found(mask, key, part, fp) -> pa.RecordBatch:
            n = len(fp)
            new = np.flatnonzero(np.r_[True, (mask[1:] != mask[:-1]) | (key[1:] != key[:-1]) | (part[1:] != part[:-1])]) if n else empty
            size = np.diff(np.r_[new, n])
            group, u = np.repeat(np.arange(len(new)), size), fp.view(np.uint64)
            a, b = [], []
            small = size <= 32
            use = np.flatnonzero(small[group]) if n else empty
            g, v = group[use], u[use]
            t = _table(v, refs) if len(v) else None
            for d in range(1, int(size[small].max(initial=1))):
                i = np.flatnonzero(g[d:] == g[:-d])
                for row in t:
                    i = i[np.abs(row[i + d] - row[i]) <= max_bits]
                i = i[np.bitwise_count(v[i + d] ^ v[i]) <= max_bits]
                a.append(v[i])
                b.append(v[i + d])
            for k in np.flatnonzero(~small):
                own = np.unique(u[new[k] : new[k] + size[k]])
                if e := linked_sets(own, max_bits, refs):
                    e = np.array(e)
                    a.append(own[e[:, 0]])
                    b.append(own[e[:, 1]])
            a, b = (np.concatenate(x).view(np.int64) if x else empty for x in (a, b))
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in it:
            cols = [np.concatenate((r, batch.column(i).to_numpy(zero_copy_only=False))) for i, r in enumerate(rest)]
            if not len(cols[0]):
                continue
            last = np.flatnonzero((cols[0] != cols[0][-1]) | (cols[1] != cols[1][-1]) | (cols[2] != cols[2][-1]))
            cut = last[-1] + 1 if len(last) else 0
            rest = tuple(c[cut:] for c in cols)
            if cut:
                yield found(*(c[:cut] for c in cols))
        if len(rest[0]):
            yield found(*rest)

    return run


def similar_fingerprints(fps: DataFrame, max_bits: int = 4, blocks: int | None = None) -> DataFrame:
    """Edges (a, b) between distinct fingerprints (column fp) that connect exactly the fingerprints that links of at
    most max_bits bits connect. blocks: more of them make longer keys for more rows (the number follows the rows' count); the links are the same."""
    blocks = blocks or key_blocks(fps.count(), max_bits)
    masks = F.array(*[F.lit(m) for m in _block_keys(blocks, blocks - max_bits)])
    keyed = fps.select("fp", F.explode(masks).alias("mask")).select("mask", F.col("fp").bitwiseAND(F.col("mask")).alias("key"), "fp")
    heavy = keyed.groupBy("mask", "key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > MAX_GROUP)
    heavy = heavy.select("mask", "key", F.ceil(F.col("n") / (MAX_GROUP // 2)).cast("long").alias("chunks"))
    keyed = keyed.join(heavy, ["mask", "key"], "left")
    chunk = F.pmod(F.xxhash64("fp"), F.col("chunks"))
    # a row of chunk c goes to the pairs {c, j} of chunks, for every j
    parts = F.transform(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1), lambda j: F.least(j, chunk) * F.col("chunks") + F.greatest(j, chunk))
    keyed = keyed.select("mask", "key", F.explode(F.when(F.col("chunks").isNull(), F.array(F.lit(0).cast("long"))).otherwise(parts)).alias("part"), "fp")
    dealt = keyed.repartition("mask", "key", "part").sortWithinPartitions("mask", "key", "part", "fp")
    return dealt.mapInArrow(_links(max_bits), "a long, b long").distinct()


def _grouped(docs: DataFrame, width: int, max_bits: int, blocks: int | None) -> DataFrame:
    """(__rid, doc_id, fp, component_id, keep) of wrapped rows."""
    rows, scratch = written(fingerprints(docs, width), "fingerprints"), Scratch()
    classes = scratch(rows.groupBy("fp").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", RID)).alias("first")), "classes")
    comps = connected_components(similar_fingerprints(classes.select("fp"), max_bits, blocks), scratch=scratch).withColumnRenamed("node", "fp")
    labels = classes.join(comps, "fp", "left").select("fp", "first", F.coalesce("component", "fp").alias("component"))
    reps = labels.groupBy("component").agg(F.min("first").alias("rep"))
    labels = written(labels.join(reps, "component").select("fp", F.col("rep.doc_id").alias("component_id"), F.col(f"rep.{RID}").alias("rep_rid")), "labels")
    scratch.clear()
    return rows.join(labels, "fp").select(RID, "doc_id", "fp", "component_id", (F.col(RID) == F.col("rep_rid")).alias("keep"))


def near_duplicates(docs: DataFrame, width: int = 4, max_bits: int = 4, blocks: int | None = None) -> DataFrame:
    """(__rid, doc_id, fp, component_id, keep): component_id is the smallest doc_id reachable over links, itself
    included; keep marks one row of each component, the first row of that id."""
    return _grouped(wrapped(docs), width, max_bits, blocks)


def drop_near_duplicates(docs: DataFrame, width: int = 4, max_bits: int = 4, blocks: int | None = None) -> DataFrame:
    """The documents, all columns, with one row of each near-duplicate group."""
    rows = wrapped(docs)
    keep = _grouped(rows, width, max_bits, blocks).where("keep").select(RID)
    return rows.join(keep, RID, "left_semi").select(*unwrapped(docs))
