"""Benchmark decontamination: passages of a document within a small edit distance of a benchmark item.

Texts are lower-cased words (runs of letters, digits and underscores) and the edit distance counts words. An item of m
words is found in a document where some passage is at most ``floor((1 - similarity) * m)`` edits away.

1. CGK random walk: a walk of ``STEPS`` steps over words copies the current word and moves on by a random bit of (step,
   word), so words a small edit distance apart mostly become copies at a small Hamming distance.
2. Bit sampling: a table has a walk of its own and samples ``samples`` of its steps. Of each item one part, from an offset
   that differs between tables, is embedded and filed under its sampled words. The same walk starts at each word of a
   document; where its sampled words are filed, the item-sized window around is a candidate. Parts whose samples see
   fewer than three words apart are not filed. Tables are added until items edited at random up to the limit are found
   with the target recall, in each class of sizes.
3. Items whose limit is one edit or none need no chance: one half of them is whole in the passage, so both are filed.
4. The exact edit distance of the item to the best passage around the window verifies candidates.

The benchmark is broadcast in blocks of some ``BLOCK_WORDS`` words, built one after the other, one pass over the
documents for each block. Documents are never shuffled.

Defined cases: items of fewer than ``min_words`` words (five) aren't searched for; null texts are empty; null and repeated
ids keep their rows; equal items are reported each; of equally good passages the first to end counts; long texts are
searched whole; an empty table on either side gives no matches; other columns are ignored by ``leaks`` and kept, whatever
their names, by ``drop_leaks``.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from quadindex.llm.common import text_or_empty

BLOCK_WORDS = 1 << 20
MIN_WORDS, STEPS = 5, 10
#: Odd multiplier of the keys of sampled words.
MIX = np.uint64(0x9E3779B97F4A7C15)
_WORD = re.compile(r"\w+")


def words(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def limit_of(m: int, similarity: float) -> int:
    return int((1 - similarity) * m + 1e-9)


class Walk:
    """One CGK random walk over symbols, sampled at its first step and at others."""

    def __init__(self, symbols: int, samples: int, seed: int, number: int):
        rng = np.random.default_rng([seed, number])
        self.at = [0, *sorted((1 + rng.choice(STEPS - 1, size=samples - 1, replace=False)).tolist())]
        self.bits = rng.integers(0, 2, size=(STEPS, symbols), dtype=np.int32)
        self.offset = float(rng.random())

    def keys(self, line: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The key of the sampled symbols of the walk from each start, and how many places they were seen at."""
        at, key, places = start.astype(np.int32), np.zeros(len(start), dtype=np.uint64), np.zeros(len(start), dtype=np.int32)
        last = np.full(len(start), -1, dtype=np.int32)
        for j in range(self.at[-1] + 1):
            now = line[at]
            if j in self.at:
                key = (key + now.astype(np.uint64) + np.uint64(1)) * MIX
                key ^= key >> np.uint64(29)
                places += at != last
                last = at
            at = at + self.bits[j][now]
        return key, places


def passage_distance(items: np.ndarray, texts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edit distance of each item (rows, m) to the best passage of its text (rows, n), and where that passage ends.
    Symbol -1 in a text matches nothing."""
    rows, m = items.shape
    steps = np.arange(m + 1)
    d = np.tile(steps, (rows, 1))
    best, end = d[:, m].copy(), np.zeros(rows, dtype=np.int64)
    for j in range(texts.shape[1]):
        new = np.empty_like(d)
        new[:, 0] = 0
        new[:, 1:] = np.minimum(d[:, 1:] + 1, d[:, :-1] + (items != texts[:, j : j + 1]))
        d = np.minimum.accumulate(new - steps, axis=1) + steps
        better = d[:, m] < best
        best[better], end[better] = d[better, m], j + 1
    return best, end


class Items:
    """One block of the benchmark, ready for search."""

    def __init__(self, items: list[tuple], similarity: float, recall: float, min_words: int = MIN_WORDS, seed: int = 17):
        self.similarity = similarity
        own = [(i, words(t)) for i, t in items]
        own = [(i, w) for i, w in own if len(w) >= max(1, min_words)]
        self.vocabulary = {w: k + 1 for k, w in enumerate(sorted({x for _, ws in own for x in ws}))}
        self.names = [i for i, _ in own]
        self.ids = [np.array([self.vocabulary[x] for x in w], dtype=np.int32) for _, w in own]
        self.sizes = np.array([len(x) for x in self.ids], dtype=np.int64)
        self.limits = np.array([limit_of(int(m), similarity) for m in self.sizes], dtype=np.int64)
        self.walked = np.flatnonzero(self.limits > 1)
        self.halves = self._halves(np.flatnonzero(self.limits <= 1))
        # chance meetings of a table grow with the items: longer samples for more of them
        self.samples = min(STEPS, 3 + (len(own) > 1 << 12) + (len(own) > 1 << 16))
        self.tables: list[tuple] = []
        self._add_tables(recall, seed)

    def _halves(self, some: np.ndarray) -> dict[int, tuple]:
        """By length: sorted keys of the halves of the items, whose they are and where they begin."""
        rows: dict[int, list[tuple[int, int, int]]] = {}
        for k in some.tolist():
            m = len(self.ids[k])
            cuts = [(0, m)] if not self.limits[k] else [(0, m // 2), (m // 2, m)]
            for a, b in cuts:
                key = self._run(self.ids[k], np.array([a]), b - a)[0]
                rows.setdefault(b - a, []).append((int(key), k, a))
        return {n: self._filed(r) for n, r in rows.items()}

    @staticmethod
    def _run(line: np.ndarray, start: np.ndarray, n: int) -> np.ndarray:
        key = np.zeros(len(start), dtype=np.uint64)
        for j in range(n):
            key = (key + line[start + j].astype(np.uint64) + np.uint64(1)) * MIX
            key ^= key >> np.uint64(29)
        return key

    @staticmethod
    def _filed(rows: list[tuple[int, int, int]]) -> tuple:
        rows = sorted(rows)
        key, item, place = (np.array(x, dtype=t) for x, t in zip(zip(*rows, strict=True), (np.uint64, np.int64, np.int64), strict=True)) if rows else (np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64))
        keys, first = np.unique(key, return_index=True)
        return keys, np.append(first, len(key)), item, place

    def _add_tables(self, recall: float, seed: int) -> None:
        """Adds tables until randomly edited copies of items are found with the target recall, in each class of sizes."""
        if not len(self.walked):
            return
        rng = np.random.default_rng([seed, 1])
        classes = np.floor(np.log2(self.sizes)).astype(int)
        copies, of, cls = [], [], []
        for c in np.unique(classes[self.walked]):
            for k in np.resize(rng.permutation(self.walked[classes[self.walked] == c]), 400).tolist():
                y = self.ids[k].tolist()
                for _ in range(int(self.limits[k])):
                    p, kind = int(rng.integers(max(1, len(y)))), int(rng.integers(3))
                    y[p : p + (kind != 1)] = [] if kind == 2 else [0]
                copies.append(np.array(y, dtype=np.int32))
                of.append(k)
                cls.append(c)
        line, begin, sizes = self._line(copies)
        cls, found = np.array(cls), np.zeros(len(copies), dtype=bool)
        while min(found[cls == c].mean() for c in np.unique(cls)) < recall:
            walk = Walk(len(self.vocabulary) + 1, self.samples, seed, len(self.tables))
            rows = []
            for k in self.walked.tolist():
                at = np.array([round(walk.offset * max(0, len(self.ids[k]) - STEPS))])
                key, places = walk.keys(np.append(self.ids[k], np.zeros(STEPS, np.int32)), at)
                if places[0] >= min(3, self.samples):
                    rows.append((int(key[0]), k, int(at[0])))
            first = np.zeros(len(self.vocabulary) + 1, dtype=bool)
            first[[self.ids[k][p] for _, k, p in rows]] = True
            self.tables.append((walk, first, self._filed(rows)))
            doc, item, _ = self._met(self.tables[-1], line, begin)
            found[doc[item == np.array(of)[doc]]] = True

    @staticmethod
    def _line(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All texts in one line with gaps that no walk crosses, where each begins and its size."""
        sizes = np.array([len(p) for p in parts], dtype=np.int64)
        begin = np.concatenate(([0], np.cumsum(sizes + STEPS)[:-1])) if len(parts) else np.empty(0, np.int64)
        line = np.zeros(int((sizes + STEPS).sum()) + STEPS, dtype=np.int32)
        for b, p in zip(begin.tolist(), parts, strict=True):
            line[b : b + len(p)] = p
        return line, begin, sizes

    @staticmethod
    def _looked_up(filed: tuple, key: np.ndarray, pos: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, item, start of the item-sized window in the text) of the keys that are filed."""
        keys, bounds, item, place = filed
        if not len(keys) or not len(key):
            return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64)
        k = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
        hit = keys[k] == key
        pos, k = pos[hit], k[hit]
        each = bounds[k + 1] - bounds[k]
        src = np.repeat(bounds[k], each) + np.arange(each.sum()) - np.repeat(np.cumsum(each) - each, each)
        pos = np.repeat(pos, each)
        doc = np.searchsorted(begin, pos, side="right") - 1
        return doc, item[src], pos - begin[doc] - place[src]

    def _met(self, table: tuple, line: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        walk, first, filed = table
        pos = np.flatnonzero(first[line[: len(line) - STEPS]])
        return self._looked_up(filed, walk.keys(line, pos)[0], pos, begin)

    def candidates(self, line: np.ndarray, begin: np.ndarray) -> np.ndarray:
        """Distinct (text, item, start) of the windows that some table or half finds."""
        found = [self._met(t, line, begin) for t in self.tables]
        for n, filed in self.halves.items():
            pos = np.flatnonzero(line[: len(line) - STEPS])
            pos = pos[pos + n <= len(line)]
            found.append(self._looked_up(filed, self._run(line, pos, n), pos, begin))
        rows = np.concatenate([np.stack(f, axis=1) for f in found]) if found else np.empty((0, 3), np.int64)
        return np.unique(rows, axis=0)

    def matches(self, texts: list[str]) -> list[tuple[int, int, int, int, int]]:
        """(text, item, end word, distance, item words) of each item in each text, its best passage."""
        if not self.ids or not texts:
            return []
        get = self.vocabulary.get
        line, begin, sizes = self._line([np.fromiter(map(get, w, repeat(0)), np.int32, len(w)) for w in map(words, texts)])
        cand = self.candidates(line, begin)
        out: dict[tuple[int, int], tuple[int, int, int]] = {}
        length = self.sizes[cand[:, 1]]
        for m in np.unique(length).tolist():
            c, k = cand[length == m], limit_of(m, self.similarity)
            for some in np.array_split(c, max(1, len(c) // 4096)):
                doc, item, start = some.T
                around = self._cut(line, begin, sizes, doc, start - k, m + 2 * k)
                d, end = passage_distance(np.stack([self.ids[i] for i in item.tolist()]), around)
                ok = np.flatnonzero(d <= k)
                for t, i, e, x in zip(doc[ok].tolist(), item[ok].tolist(), (end + start - k)[ok].tolist(), d[ok].tolist(), strict=True):
                    if (x, e) < out.get((t, i), (x, e + 1, 0))[:2]:
                        out[t, i] = (x, e, m)
        return [(t, i, e, x, m) for (t, i), (x, e, m) in sorted(out.items())]

    @staticmethod
    def _cut(line, begin, sizes, doc, start, n) -> np.ndarray:
        at = start[:, None] + np.arange(n)
        inside = (at >= 0) & (at < sizes[doc][:, None])
        return np.where(inside, line[np.clip(begin[doc][:, None] + at, 0, len(line) - 1)], -1)


def benchmark_blocks(benchmark: DataFrame, similarity: float, recall: float, min_words: int = MIN_WORDS) -> Iterator[Items]:
    """The benchmark's blocks, one at a time: the driver holds a single one."""
    rows = benchmark.select("item_id", text_or_empty(benchmark).alias("text"))
    size = rows.agg(F.sum(F.length("text"))).first()[0] or 0
    n = max(1, -(-size // (6 * BLOCK_WORDS)))
    for k in range(n):
        own = rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k).collect()
        yield Items(sorted(((r["item_id"], r["text"]) for r in own), key=lambda r: (r[0] is None, r)), similarity, recall, min_words)


def leaks(docs: DataFrame, benchmark: DataFrame, similarity: float = 0.8, recall: float = 0.99, min_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, item_id, end_word, edits, item_words, similarity): a row for each document and item found in it."""
    rows = docs.select("doc_id", text_or_empty(docs).alias("text"))
    kinds = rows.schema["doc_id"].dataType.simpleString(), benchmark.schema["item_id"].dataType.simpleString()
    item_type = to_arrow_type(benchmark.schema["item_id"].dataType)
    out = None
    for block in benchmark_blocks(benchmark, similarity, recall, min_words):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(it: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for b in it:
                for i in range(0, b.num_rows, 1000):
                    part = b.slice(i, 1000)
                    found = shared.value.matches(part.column(1).to_pylist())
                    doc, item, end, d, m = zip(*found, strict=True) if found else ([], [], [], [], [])
                    names = shared.value.names
                    yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(doc, pa.int64())), pa.array([names[k] for k in item], item_type), pa.array(end, pa.int64()), pa.array(d, pa.int32()), pa.array(m, pa.int32())], names=["doc_id", "item_id", "end_word", "edits", "item_words"])

        found = rows.mapInArrow(run, f"doc_id {kinds[0]}, item_id {kinds[1]}, end_word long, edits int, item_words int")
        out = found if out is None else out.unionByName(found)
    return out.withColumn("similarity", 1 - F.col("edits") / F.col("item_words"))


def drop_leaks(docs: DataFrame, benchmark: DataFrame, similarity: float = 0.8, recall: float = 0.99, min_words: int = MIN_WORDS) -> DataFrame:
    """The documents, all columns, in which no item was found."""
    columns = docs.columns
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("doc"), text_or_empty(docs).alias("text"))
    for block in benchmark_blocks(benchmark, similarity, recall, min_words):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(it: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for b in it:
                for i in range(0, b.num_rows, 1000):
                    part = b.slice(i, 1000)
                    clean = np.ones(part.num_rows, dtype=bool)
                    clean[[t for t, *_ in shared.value.matches(part.column(1).to_pylist())]] = False
                    yield part.filter(pa.array(clean))

        rows = rows.mapInArrow(run, rows.schema)
    return rows.select(*[F.col(f"doc.`{c}`") for c in columns])
