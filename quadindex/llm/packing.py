"""Cost-balanced packing of documents into token sequences.

A piece of n tokens costs ``linear * n + quadratic * n**2`` (attention looks back within a piece). Within a group of about
``group_tokens`` tokens, whole chunks of a sequence's capacity become sequences; the remainders are assigned in descending
order, each to the sequence of lowest cost that has room for it, and are cut only where none has. There are exactly as
many full sequences as the tokens fill; the tokens left over (fewer than a sequence has) go to sequences whose
lengths are powers of two, so nothing is padded. Groups are made where documents are read: no row is shuffled, a task
holds one group at a time, and a lost task gives the same pieces again.

A document's ids are the tokenizer's, then ``end_id``. A sequence id is the partition number, then a running number.

Defined cases: a null or empty text is the end id alone; null and repeated ids keep their rows (each row is a document);
a text longer than a group is one group of its own; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
import os
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from quadindex.llm.common import text_or_empty

Piece = tuple[int, int, int]  # document, start, length


class Encoder:
    """ids(text) as tokenizers gives them for the .json file. A file of the same vocabulary as ranks makes
    texts of plain characters faster; the ids are the same."""

    def __init__(self, path: str, ranks: str | None = None):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import regex
        from tokenizers import Tokenizer

        self.library, self.fast = Tokenizer.from_file(path), None
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.plain = regex.compile(r"[\t\n\r\x20-\x7e¡-ɏ]*+")
        if ranks:
            from quadindex import _tokenizer_assets
            import tiktoken

            with open(ranks, "rb") as f:
                table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})

    def ids(self, text: str) -> np.ndarray:
        if self.fast and self.plain.fullmatch(text) and not any(s in text for s in self.special):
            return np.array(self.fast.encode_ordinary(text), dtype="<u4")
        return np.array(self.library.encode(text, add_special_tokens=False).ids, dtype="<u4")


@lru_cache(maxsize=4)
def encoder(path: str, ranks: str | None = None) -> Encoder:
    return Encoder(path, ranks)


def assign(lengths: list[int], capacity: int, linear: float = 1.0, quadratic: float = 1e-3) -> list[list[Piece]]:
    """Sequences of pieces for documents of these lengths."""
    out: list[list[Piece]] = []
    rests: list[Piece] = []
    for d, n in enumerate(lengths):
        whole = n // capacity * capacity
        out += [[(d, at, capacity)] for at in range(0, whole, capacity)]
        if n > whole:
            rests.append((d, whole, n - whole))
    rests.sort(key=lambda p: (-p[2], p[0]))
    n_full, spare = divmod(sum(p[2] for p in rests), capacity)
    last: list[Piece] = []
    need = spare
    while need:
        d, at, n = rests.pop()
        take = min(n, need)
        last.append((d, at + n - take, take))
        if n > take:
            rests.append((d, at, n - take))
        need -= take
    bins: list[list[Piece]] = [[] for _ in range(n_full)]
    cost, room = np.zeros(n_full), np.full(n_full, capacity)
    while rests:
        rests.reverse()  # the longest is the last now
        cut: list[Piece] = []
        while rests:
            d, at, n = rests.pop()
            fits = np.flatnonzero(room >= n)
            if not len(fits):
                fits = np.flatnonzero(room > 0)
            k = int(fits[np.argmin(cost[fits])])
            take = min(n, int(room[k]))
            bins[k].append((d, at, take))
            room[k] -= take
            cost[k] += linear * take + quadratic * take * take
            if n > take:
                cut.append((d, at + take, n - take))
        rests = sorted(cut, key=lambda p: (-p[2], p[0]))
    out += bins
    size = 1 << 62
    while spare:
        size = 1 << (spare.bit_length() - 1)
        own, need = [], size
        while need:
            d, at, n = last.pop()
            take = min(n, need)
            own.append((d, at, take))
            if n > take:
                last.append((d, at + take, n - take))
            need -= take
        out.append(own)
        spare -= size
    return out


def pack(docs: DataFrame, path: str, ranks: str | None = None, capacity: int = 2048, end_id: int = 1, group_tokens: int = 1 << 20) -> DataFrame:
    """(doc_id, start, length, ids binary of little-endian unsigned 32-bit numbers, doc_tokens, sequence_id, offset)."""
    rows = docs.select("doc_id", text_or_empty(docs).alias("text"))
    kind = rows.schema["doc_id"].dataType

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc = encoder(path, ranks)
        number = TaskContext.get().partitionId() << 33
        names, held, total = [], [], 0

        def packed() -> Iterator[pa.RecordBatch]:
            nonlocal number
            cols: list[list] = [[] for _ in range(7)]
            size = 0
            for pieces in assign([len(x) for x in held], capacity):
                offset = 0
                for d, at, n in pieces:
                    for c, v in zip(cols, (names[d], at, n, held[d][at : at + n].tobytes(), len(held[d]), number, offset), strict=True):
                        c.append(v)
                    offset += n
                    size += 4 * n
                number += 1
                if size >= 4 << 20:
                    yield batch(cols)
                    cols, size = [[] for _ in range(7)], 0
            if cols[0]:
                yield batch(cols)

        for b in it:
            for i, x in zip(b.column(0), b.column(1), strict=True):
                ids = np.append(enc.ids(x.as_py()), np.array([end_id], "<u4"))
                names.append(i.as_py())
                held.append(ids)
                total += len(ids)
                if total >= group_tokens:
                    yield from packed()
                    names, held, total = [], [], 0
        if held:
            yield from packed()

    schema = pa.schema([("doc_id", _arrow(kind)), ("start", pa.int64()), ("length", pa.int64()), ("ids", pa.binary()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64())])

    def batch(cols: list[list]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

    return rows.mapInArrow(run, f"doc_id {kind.simpleString()}, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long")


def _arrow(kind) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)
