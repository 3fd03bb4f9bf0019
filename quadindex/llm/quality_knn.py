"""Quality classifier: nearest-neighbour voting over latent-semantic vectors.

Features of a text are hashed counts of its lower-cased words (log term frequency times inverse document frequency) and
of the shapes of its words (case, digits, punctuation; repeats of the word before), each half scaled to length 1. A
truncated singular value decomposition of the labelled sample gives the latent space. The sample's vectors and labels are
broadcast (at most ``bound`` rows of ``dims`` numbers); every document's cosines with all of them are computed
exactly, in blocks, and the ``k`` nearest vote with their cosine as weight.

The classifier is fitted on a sample of at most ``bound`` labelled rows, drawn by a hash of the id; scoring covers all
rows and whole texts. Labels, lang, source and doc_id are no inputs of a score.

Defined cases: a null text is empty; a text without any similarity to the sample (an empty one) gets the sample's mean
label; with no labelled row every score is 1; a null label isn't used; a document labelled more than once counts
once for each different label, and of several texts of one id the least is learnt from; neighbours tied for the last place
are chosen by their place in the sorted sample; null ids are kept and never labelled; texts are read whole, however long;
an empty table gives an empty result; other columns are ignored by ``quality`` and kept, whatever their names, by
``keep_good``.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadindex.llm.common import id_remainder, text_or_empty

N_WORDS, N_SHAPES = 1024, 128
N_FEATURES = N_WORDS + N_SHAPES
_KEPT = 1 << 18
_LETTERS = [(re.compile(r"[^\W\d_]+"), lambda m: "A" if m[0].isupper() else "a" if m[0].islower() else "Aa" if m[0].istitle() else "aA"), (re.compile(r"\d+"), "0"), (re.compile(r"(.)\1+"), r"\1")]


class Features:
    """Counts of hashed words and shapes; what a word hashes to is kept for the frequent ones."""

    def __init__(self):
        self.kept: dict[str, tuple[int, int]] = {}

    def of_word(self, w: str) -> tuple[int, int]:
        shape = w
        for pattern, to in _LETTERS:
            shape = pattern.sub(to, shape)
        out = (zlib.crc32(w.lower().encode("utf-8", "surrogatepass")) % N_WORDS, N_WORDS + zlib.crc32(shape.encode("utf-8", "surrogatepass")) % (N_SHAPES - 1))
        if len(self.kept) >= _KEPT:
            self.kept.clear()
        self.kept[w] = out
        return out

    def counts(self, text: str) -> np.ndarray:
        words = text.split()
        get, of = self.kept.get, self.of_word
        pairs = np.array([get(w) or of(w) for w in words], dtype=np.int64).ravel()
        out = np.bincount(pairs, minlength=N_FEATURES).astype(np.float32)
        out[-1] = sum(map(eq, words, words[1:]))
        return out


def weighted(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    w, s = np.log1p(counts[:, :N_WORDS]) * idf, counts[:, N_WORDS:] / np.maximum(1, counts[:, N_WORDS:].sum(1, keepdims=True))
    s = np.sqrt(s)
    return np.hstack([x / np.maximum(1e-12, np.linalg.norm(x, axis=1, keepdims=True)) * f for x, f in ((w, 0.6), (s, 0.8))]).astype(np.float32)


class Neighbours:
    def __init__(self, counts: np.ndarray, labels: np.ndarray, dims: int, k: int):
        self.k, self.labels = k, labels.astype(np.float32)
        self.prior = float(labels.mean()) if len(labels) else 1.0
        self.idf = (np.log((1 + len(counts)) / (1 + (counts[:, :N_WORDS] > 0).sum(0))) + 1).astype(np.float32)
        x = weighted(counts, self.idf)
        _, vectors = np.linalg.eigh(x.T.astype(np.float64) @ x)  # right singular vectors, the largest last
        self.space = np.ascontiguousarray(vectors[:, ::-1][:, :dims]).astype(np.float32)
        self.refs = np.ascontiguousarray(self.latent(x).T)

    def latent(self, x: np.ndarray) -> np.ndarray:
        v = x @ self.space
        return v / np.maximum(1e-12, np.linalg.norm(v, axis=1, keepdims=True))

    def scores(self, counts: np.ndarray) -> np.ndarray:
        out = np.full(len(counts), self.prior)
        if not len(self.labels):
            return out
        v = self.latent(weighted(counts, self.idf))
        k = min(self.k, len(self.labels))
        for at in range(0, len(v), 256):
            cos = v[at : at + 256] @ self.refs
            near = np.argpartition(-cos, k - 1, axis=1)[:, :k]
            w = np.maximum(0, np.take_along_axis(cos, near, 1)).astype(np.float64)
            total = w.sum(1)
            got = (w * self.labels[near]).sum(1) / np.maximum(1e-12, total)
            out[at : at + 256] = np.where(total > 1e-9, np.clip(got, 0, 1), self.prior)
        return out


def fit(docs: DataFrame, labels: DataFrame, bound: int = 4096, dims: int = 64, k: int = 15) -> Neighbours:
    """labels: (doc_id, label) of the rows that may be learnt from."""
    labels = labels.where("doc_id is not null and label is not null").select("doc_id", "label").distinct()
    picked = labels.orderBy(F.xxhash64("doc_id", F.lit(8)), "doc_id", "label").limit(bound)
    rows = docs.select("doc_id", text_or_empty(docs).alias("text")).join(F.broadcast(picked), "doc_id")
    rows = rows.groupBy("doc_id", "label").agg(F.min("text").alias("text")).select("text", "label")

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Features()
        for b in it:
            yield pa.RecordBatch.from_arrays([pa.array([f.counts(x.as_py()).tobytes() for x in b.column(0)], pa.binary()), b.column(1).cast(pa.int32())], names=["counts", "label"])

    got = rows.mapInArrow(run, "counts binary, label int").toArrow()
    raw = sorted(zip(got.column(0).to_pylist(), got.column(1).to_pylist(), strict=True))
    counts = np.frombuffer(b"".join(c for c, _ in raw), dtype=np.float32).reshape(-1, N_FEATURES)
    return Neighbours(counts, np.array([y for _, y in raw], dtype=np.float64), dims, k)


def _scored(docs: DataFrame, model: Neighbours) -> DataFrame:
    """(doc, score): each row as a struct, so that no name can clash; nothing is shuffled."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), text_or_empty(docs).alias("text"))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Features()
        for b in it:
            for i in range(0, b.num_rows, 1024):
                part = b.slice(i, 1024)
                counts = np.stack([f.counts(x.as_py()) for x in part.column(1)])
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(shared.value.scores(counts))], names=["doc", "score"])

    return rows.mapInArrow(run, rows.select("doc", F.lit(0.0).alias("score")).schema)


def learnable(labels: DataFrame, target: str = "quality") -> DataFrame:
    """Labels of the rows that may be learnt from: crc32 of the id modulo 4 is not 2."""
    return labels.where(id_remainder(labels["doc_id"], 4) != 2).select("doc_id", F.col(target).alias("label"))


def quality(docs: DataFrame, labels: DataFrame, cutoff: float = 0.7, **options) -> DataFrame:
    """(doc_id, held_out, score, predicted)."""
    scored = _scored(docs.select("doc_id", "text"), fit(docs, learnable(labels), **options)).select("doc.doc_id", "score")
    return scored.select("doc_id", (id_remainder(F.col("doc_id"), 4) == 2).alias("held_out"), "score", (F.col("score") >= cutoff).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, cutoff: float = 0.7, **options) -> DataFrame:
    """The documents, all columns, that the classifier doesn't reject."""
    scored = _scored(docs, fit(docs, learnable(labels), **options))
    return scored.where(F.col("score") >= cutoff).select(*[F.col(f"doc.`{c}`") for c in docs.columns])
