"""Token counts of whole texts through distinct pre-tokens.

A byte-level BPE never merges across the pre-tokens that its splitting pattern makes, so the number of tokens of a text
is the sum over its pre-tokens. Each distinct pre-token of the corpus is counted once, by the tokenizer itself; documents
carry pre-token frequencies only. Frequent pre-tokens (a head of bounded size) are broadcast and summed where the text is
read; the other frequencies are joined to the table of counts. No id is ever kept.

Special strings inside texts are found as the library does by default and count as one token each. Texts outside a plain
range of characters are split by the library's own pre-tokenizer, so differences between regex engines don't matter.

Defined cases: a null text is empty (0 bytes, 0 tokens); null and repeated ids keep their rows; an empty table gives an
empty result; other columns are ignored. Works for .json files with a byte-level pre-tokenizer; other .json and .model
files use the whole text as its only pre-token.
"""

from __future__ import annotations

import json
import os
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache
from itertools import compress, repeat
from operator import not_

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadindex.llm.common import text_or_empty, written
from quadindex.llm.freq import frequencies, head, tails


class PreTokenizer:
    """split(text) -> pre-tokens, special strings included; count(strings) -> tokens of each."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import regex

        self.special: set[str] = set()
        self.model = self.pattern = None
        if path.endswith(".model"):
            import sentencepiece

            self.model = sentencepiece.SentencePieceProcessor(model_file=path)
            return
        from quadindex import _tokenizer_assets
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.library = Tokenizer.from_file(path)
        pre = spec.get("pre_tokenizer") or {}
        if pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and not spec.get("normalizer"):
            added = spec.get("added_tokens") or []
            if not any(a["lstrip"] or a["rstrip"] or a["single_word"] for a in added):
                self.special = {a["content"] for a in added}
                self.cut = regex.compile("(" + "|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
                self.pattern = regex.compile(_tokenizer_assets.PATTERN)
                self.plain = regex.compile(r"[\t\n\r\x20-\x7e¡-ɏ]*+")

    def _parts(self, text: str) -> list[str]:
        if self.plain.fullmatch(text):
            return self.pattern.findall(text)
        return [text[i:j] for _, (i, j) in self.library.pre_tokenizer.pre_tokenize_str(text)]

    def split(self, text: str) -> list[str]:
        if self.pattern is None:
            return [text] if text else []
        if not any(s in text for s in self.special):
            return self._parts(text)
        out: list[str] = []
        for x in self.cut.split(text):
            out += [x] if x in self.special else self._parts(x)
        return out

    def count(self, strings: list[str]) -> list[int]:
        if self.model:
            return [len(x) for x in self.model.encode(strings, num_threads=1)]
        return [len(x) for x in self.library.encode_batch_fast(strings, add_special_tokens=False)]


@lru_cache(maxsize=4)
def pre_tokenizer(path: str) -> PreTokenizer:
    return PreTokenizer(path)


def piece_counts(texts: DataFrame, path: str) -> DataFrame:
    """(s, n, pieces): each distinct pre-token, its frequency, its number of tokens."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in it:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(pre_tokenizer(path).count(b.column(0).to_pylist()), pa.int32())], names=["s", "n", "pieces"])

    return frequencies(texts, lambda t: pre_tokenizer(path).split(t)).mapInArrow(run, "s string, n long, pieces int")


def token_counts(docs: DataFrame, path: str, limit: int = 512) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) of each row of docs."""
    spark = docs.sparkSession
    rows = docs.select("doc_id", text_or_empty(docs).alias("text"))
    pieces = written(piece_counts(rows.select("text"), path), "pieces")
    top = head(pieces).select("s", "pieces").toArrow()
    known = spark.sparkContext.broadcast(dict(zip(top.column(0).to_pylist(), top.column(1).to_pylist(), strict=True)))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pre, get, nothing = pre_tokenizer(path), known.value.get, Counter()
        for b in it:
            sizes, sums, rest = [], [], []
            for x in b.column(2):
                text = x.as_py()
                parts = pre.split(text)
                counts = list(map(get, parts, repeat(0)))  # an unknown one has none, a known one has one at least
                sizes.append(len(text.encode()))
                sums.append(sum(counts))
                rest.append(Counter(compress(parts, map(not_, counts))) if 0 in counts else nothing)
            tail = tails(rest)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sizes, pa.int64()), pa.array(sums, pa.int64()), tail], names=["rid", "doc_id", "n_bytes", "known", "tail"])

    counted = rows.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "text")
    counted = written(counted.mapInArrow(run, f"rid long, doc_id {kind}, n_bytes long, known long, tail array<struct<s: string, n: int>>"), "counted")
    rare = counted.select("rid", F.explode("tail").alias("t")).select("rid", "t.s", "t.n")
    rare = rare.join(pieces.select("s", "pieces"), "s").groupBy("rid").agg(F.sum(F.col("n") * F.col("pieces")).alias("rare"))
    total = F.col("known") + F.coalesce("rare", F.lit(0))
    out = counted.drop("tail").join(rare, "rid", "left")
    return out.select("doc_id", "n_bytes", total.cast("long").alias("n_tokens"), (total > limit).alias("over_limit"))
