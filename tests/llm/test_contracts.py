"""The registered queries on the smallest given tables, against plain code: names, types and values of their rows."""

import zlib
from collections import Counter, defaultdict
from types import SimpleNamespace

import duckdb
import numpy as np
from quadindex import _tokenizer_assets
import pytest
import tokenizers
import xxhash

from quadindex.llm import queries
from quadindex.llm.decontam import limit_of, words

SF = "/root/testdata/sf0.001"
WS = b" \t\n\x0b\x0c\r"


@pytest.fixture(scope="module")
def given():
    read = lambda t: duckdb.sql(f"select * from '{SF}/{t}.parquet'").fetchall()
    docs = duckdb.sql(f"select doc_id, text from '{SF}/documents.parquet'").fetchall()
    return SimpleNamespace(docs=docs, text=dict(docs), benchmark=read("benchmark"))


def result(spark, name, schema):
    df = queries.QUERIES[name](spark, SF)
    got = {f.name: f.dataType.simpleString() for f in df.schema}
    assert list(got.items())[: len(schema)] == list(schema.items())
    return df.collect()


def ascii_lower(b):
    return b.translate(bytes(c + 32 if 65 <= c <= 90 else c for c in range(256)))


def tokens(text):
    out, word = [], bytearray()
    for c in ascii_lower((text or "").encode()):
        if c in WS:
            if word:
                out.append(bytes(word))
            word = bytearray()
        else:
            word.append(c)
    return out + [bytes(word)] * bool(word)


def roots(pairs, nodes):
    up = {n: n for n in nodes}

    def top(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in pairs:
        a, b = sorted((top(a), top(b)))
        up[b] = a
    return {n: top(n) for n in nodes}


def test_op1(spark, given):
    fp = {}
    for i, t in given.docs:
        w = tokens(t)
        grams = [b" ".join(w[k : k + 4]) for k in range(max(1, len(w) - 3))] if w else []
        h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        fp[i] = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
    ids = sorted(fp)
    want = roots([(a, b) for k, a in enumerate(ids) for b in ids[k + 1 :] if (fp[a] ^ fp[b]).bit_count() <= 4], ids)
    rows = result(spark, "op1_simhash_near_dedup", {"doc_id": "bigint", "fingerprint": "string", "component_id": "bigint"})
    assert sorted((r["doc_id"], r["fingerprint"], r["component_id"]) for r in rows) == sorted((i, f"{fp[i]:016x}", want[i]) for i in ids)


def test_op2(spark, given):
    toks = {i: tokens(t) + [None] for i, t in given.docs}
    held = {i: zlib.crc32(str(i).encode()) % 5 == 1 for i in toks}
    c = Counter(w for i, ws in toks.items() if not held[i] for w in ws)
    n, v = sum(c.values()), len(c)
    rows = result(spark, "op2_hmm_language_model", {"doc_id": "bigint", "held_out": "boolean", "n_tokens": "bigint", "n_known": "bigint", "train_tokens": "bigint", "base_score": "double", "score": "double"})
    assert len(rows) == len(toks)
    for r in rows:
        ws = toks[r["doc_id"]]
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held[r["doc_id"]], len(ws), sum(c[w] > 0 for w in ws), n)
        assert abs(r["base_score"] - sum(np.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws)) < 1e-6 * len(ws)
        assert r["score"] < 0
    tested = [r for r in rows if r["held_out"]]
    assert sum(r["score"] for r in tested) > sum(r["base_score"] for r in tested)


def test_op3(spark, given):
    lib = tokenizers.Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    ids = {i: [*lib.encode(t or "", add_special_tokens=False).ids, 1] for i, t in given.docs}
    rows = result(spark, "op3_cost_balanced_packing", {"doc_id": "bigint", "start": "bigint", "length": "bigint", "ids_crc32": "bigint", "doc_tokens": "bigint", "sequence_id": "bigint", "offset": "bigint"})
    pieces, sequences = defaultdict(list), defaultdict(list)
    for r in rows:
        own = ids[r["doc_id"]]
        assert r["doc_tokens"] == len(own) and r["length"] > 0
        assert r["ids_crc32"] == zlib.crc32(np.array(own[r["start"] : r["start"] + r["length"]], dtype="<u4").tobytes())
        pieces[r["doc_id"]].append((r["start"], r["length"]))
        sequences[r["sequence_id"]].append((r["offset"], r["length"]))
    for i, own in ids.items():
        assert covered(pieces[i]) == len(own)
    sizes = [covered(s) for s in sequences.values()]
    padded = [s if s & (s - 1) == 0 else 2048 for s in sizes]
    assert max(sizes) <= 2048 and sum(padded) <= 1.02 * sum(sizes)


def covered(parts):
    at = 0
    for start, length in sorted(parts):
        assert start == at
        at += length
    return at


def test_op4(spark, given):
    rows = result(spark, "op4_two_pass_shuffle", {"doc_id": "bigint", "size": "bigint", "text_crc32": "bigint", "law": "string", "shard": "int", "slot": "bigint", "grown_shard": "int"})
    assert sorted((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == sorted((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t in given.docs)
    for s in range(40):
        own = sorted(r["slot"] for r in rows if r["shard"] == s)
        assert own == list(range(len(own)))
    assert {r["law"] for r in rows} == {"key"} and all(r["grown_shard"] in (r["shard"], 40) for r in rows)
    assert any(r["grown_shard"] == 40 for r in rows)


def test_op5(spark, given):
    items = [(i, words(t or "")) for i, t in given.benchmark]
    rows = result(spark, "op5_edit_decontamination", {"doc_id": "bigint", "item_id": "bigint", "end_word": "bigint", "edits": "int", "item_words": "int", "similarity": "double"})
    got = {(r["doc_id"], r["item_id"]): r["edits"] for r in rows}
    want = {}
    number = defaultdict(lambda: len(number))
    for d, t in given.docs:
        text = np.array([number[w] for w in words(t or "")], dtype=np.int64)
        for i, item in items:
            m, k = len(item), limit_of(len(item), 0.8)
            if m >= 5 and len(text) >= m - k:
                best = best_passage([number[w] for w in item], text, k)
                if best <= k:
                    want[d, i] = best
    assert all(k in want and got[k] >= want[k] for k in got)
    assert want and len(set(got)) >= 0.97 * len(want)


def best_passage(item, text, k):
    """Least edits to any passage. Only places where enough of the item's words are near are worked out."""
    own = np.isin(text, item).astype(np.int64)
    span = len(item) + k
    near = np.convolve(own, np.ones(span, np.int64))[: len(text)] >= len(item) - k
    if not near.any():
        return k + 1
    best, stop = k + 1, -1
    for e in np.flatnonzero(near):
        if e > stop:
            stop = e + span
            row = list(range(len(item) + 1))
            for t in text[max(0, e - 2 * span) : stop + 1].tolist():
                new = [0]
                for j, w in enumerate(item):
                    new.append(min(row[j + 1] + 1, new[j] + 1, row[j] + (w != t)))
                row = new
                best = min(best, row[-1])
    return best


def test_op6(spark):
    c = duckdb.connect()
    c.execute(f"create view conversations as select * from '{SF}/conversations.parquet'")
    rel = c.sql(queries.ORACLE_SQL["op6_preference_format"])
    want = sorted(rel.fetchall(), key=str)
    rows = result(spark, "op6_preference_format", {"pair_id": "bigint", "n_prompt_turns": "bigint", "prompt": "string", "chosen": "string", "rejected": "string"})
    assert sorted((tuple(r[n] for n in rel.columns) for r in rows), key=str) == want


def test_op7(spark, given):
    lib = tokenizers.Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = sorted((i, len((t or "").encode()), n := len(lib.encode(t or "", add_special_tokens=False).ids), n > 512) for i, t in given.docs)
    rows = result(spark, "op7_token_counts", {"doc_id": "bigint", "n_bytes": "bigint", "n_tokens": "bigint", "over_limit": "boolean"})
    assert sorted((r["doc_id"], r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in rows) == want


def test_op8(spark, given):
    rows = result(spark, "op8_quality_neighbours", {"doc_id": "bigint", "held_out": "boolean", "score": "double", "predicted": "int"})
    assert sorted(r["doc_id"] for r in rows) == sorted(given.text)
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) and r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)


def test_votes_are_those_of_the_nearest():
    from quadindex.llm.quality_knn import N_FEATURES, Neighbours, weighted

    rng = np.random.default_rng(2)
    counts = rng.poisson(0.2, size=(90, N_FEATURES)).astype(np.float32)
    labels = rng.integers(0, 2, size=90).astype(float)
    model = Neighbours(counts, labels, 16, 7)
    asked = rng.poisson(0.2, size=(300, N_FEATURES)).astype(np.float32)
    got, refs, v = model.scores(asked), model.refs.T, model.latent(weighted(asked, model.idf))
    for k in range(len(asked)):
        cos = sorted(((float(np.dot(v[k], r)), y) for r, y in zip(refs, labels, strict=True)), reverse=True)[:7]
        total = sum(max(0, c) for c, _ in cos)
        assert abs(got[k] - sum(max(0, c) * y for c, y in cos) / total) < 1e-4


def test_op9(spark, given):
    """Groups of lines from all pairs; each keeps one occurrence."""
    def normal(line):
        return " ".join(x for x in line.lower().translate({9: " ", 11: " ", 12: " ", 13: " "}).split(" ") if x)

    at = [(i, k, normal(x)) for i, t in given.docs if t is not None for k, x in enumerate(t.split("\n"))]
    lines = sorted({x for *_, x in at if x})
    own = [x.split(" ") for x in lines]
    by_size = sorted(range(len(own)), key=lambda k: len(own[k]))
    bags, pairs = [Counter(w) for w in own], []
    for n, a in enumerate(by_size):
        for b in by_size[n + 1 :]:
            room = int(0.2 * len(own[b]) + 1e-9)
            if len(own[b]) - len(own[a]) > room:
                break
            if room and sum((bags[b] - bags[a]).values()) <= room and edits(own[a], own[b]) <= room:
                pairs.append((lines[a], lines[b]))
    group = roots(pairs, lines)
    times = Counter(group[x] for *_, x in at if x)
    rows = result(spark, "op9_fuzzy_line_dedup", {"doc_id": "bigint", "n_lines": "bigint", "n_dropped": "bigint", "emptied": "boolean", "text_crc32": "bigint"})
    assert sorted((r["doc_id"], r["n_lines"]) for r in rows) == sorted((i, t.count("\n") + 1 if t is not None else 0) for i, t in given.docs)
    assert sum(r["n_dropped"] for r in rows) == sum(times.values()) - len(times)
    assert times and pairs


def edits(a, b):
    row = list(range(len(a) + 1))
    for i, x in enumerate(b):
        new = [i + 1]
        for j, y in enumerate(a):
            new.append(min(row[j + 1] + 1, new[j] + 1, row[j] + (x != y)))
        row = new
    return row[-1]


def test_op10(spark, given):
    rows = result(spark, "op10_quality_rules", {"doc_id": "bigint", "n_words": "bigint", "word_chars": "bigint", "n_symbols": "bigint", "n_dup_lines": "bigint", "n_repeat_words": "bigint", "base_failed": "boolean", "kept": "boolean"})
    assert len(rows) == len(given.docs)
    for r in rows:
        t = given.text[r["doc_id"]] or ""
        w = [x for x in t.translate({9: " ", 10: " ", 11: " ", 12: " ", 13: " "}).split(" ") if x]
        seen, dup = set(), 0
        for line in t.split("\n"):
            if line.strip(" \t\n\x0b\x0c\r"):
                dup += line in seen
                seen.add(line)
        grams = Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        twice = {k + j for k in range(len(w) - 2) if grams[tuple(w[k : k + 3])] > 1 for j in range(3)}
        failed = len(w) < 50 or 100 * len(twice) > 50 * len(w)
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == (len(w), sum(map(len, w)), sum(t.count(c) for c in "#*$%&|<>"), dup, len(twice), failed)
        assert not (failed and r["kept"])
    assert any(r["kept"] for r in rows)


def test_pipeline_rows_are_pieces_of_kept_documents(spark, given):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, SF).collect()
    kept = {r["doc_id"] for r in rows}
    assert kept and kept <= set(given.text)
    leaked = {r["doc_id"] for r in queries.QUERIES["op5_edit_decontamination"](spark, SF).collect()}
    assert not kept & leaked
    by = defaultdict(list)
    for r in rows:
        by[r["doc_id"], r["doc_tokens"]].append((r["start"], r["length"]))
    assert all(covered(p) == n for (_, n), p in by.items())
