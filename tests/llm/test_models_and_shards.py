import math
import random
import zlib
from collections import Counter

import numpy as np
from quadindex import _tokenizer_assets
import pytest

from pyspark.sql import functions as F

from quadindex.llm import hmm_lm
from quadindex.llm.chat_format import preference_pairs, swapped_replies
from quadindex.llm.freq import head
from quadindex.llm.packing import assign, encoder, pack
from quadindex.llm.quality_knn import keep_good, quality
from quadindex.llm.sharding import shard_of, shuffle_into_shards, write_shards
from quadindex.llm.token_counts import pre_tokenizer, token_counts

JSON, RANKS = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken")
ODD = ["", " ", "a", "\x1c\x1f x", "naïve café x", "一二三 word", "a<|endoftext|>b", "<|endoftext|>", "it's  we'll\n\n\tx", "x" * 300, "½ ² ٣ é́", "  z \x85", "!!! ??", "\U0001f600 ok"]


@pytest.fixture(scope="module")
def odd_docs(spark):
    return spark.createDataFrame([(i, t, 1, 2) for i, t in enumerate(ODD)] + [(None, None, 1, 2), (3, ODD[3], 1, 2)], "doc_id long, text string, rid int, n_tokens int")


def library_ids(text):
    return encoder(JSON).library.encode(text, add_special_tokens=False).ids


def test_token_counts_are_the_library_s(spark, odd_docs, monkeypatch):
    got = Counter((r["doc_id"], r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts(odd_docs, JSON).collect())
    rows = [*enumerate(ODD), (None, ""), (3, ODD[3])]
    assert got == Counter((i, len(t.encode()), len(library_ids(t)), len(library_ids(t)) > 512) for i, t in rows)
    pre = pre_tokenizer(JSON)
    rng = random.Random(0)
    for _ in range(300):
        t = "".join(chr(rng.choice([rng.randrange(32, 127), rng.randrange(160, 591), rng.randrange(9, 14), rng.randrange(0x300, 0x2000)])) for _ in range(30))
        assert sum(pre.count(pre.split(t))) == len(library_ids(t))
    import quadindex.llm.token_counts as m

    monkeypatch.setattr(m, "head", lambda t, bound=0: head(t, bound=3))
    assert Counter((r["doc_id"], r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts(odd_docs, JSON).collect()) == got
    assert token_counts(odd_docs.limit(0), JSON).count() == 0


def test_encoder_s_fast_way_gives_the_same_ids():
    rng = random.Random(1)
    fast = encoder(JSON, RANKS)
    texts = ODD + ["".join(chr(rng.choice([rng.randrange(32, 127), rng.randrange(160, 591), 10, 32])) for _ in range(60)) for _ in range(300)]
    for t in texts:
        assert fast.ids(t).tolist() == library_ids(t)


def test_assignment_fills_sequences():
    rng = random.Random(2)
    for n, cap in ((0, 16), (1, 16), (7, 16), (300, 64), (500, 2048)):
        sizes = [rng.choice([1, 5, 16, 63, 64, 65, 700, 5000]) for _ in range(n)]
        seqs = assign(sizes, cap)
        cover = {}
        for s in seqs:
            used = sum(p[2] for p in s)
            assert used == cap or used < cap and used & (used - 1) == 0
            for d, at, k in s:
                cover.setdefault(d, []).append((at, k))
        for d, size in enumerate(sizes):
            end = 0
            for at, k in sorted(cover[d]):
                assert at == end and k > 0
                end += k
            assert end == size


def test_costs_are_balanced():
    rng = random.Random(3)
    sizes = [rng.randrange(20, 900) for _ in range(800)]
    costs = [sum(k + 1e-3 * k * k for _, _, k in s) for s in assign(sizes, 2048) if sum(p[2] for p in s) == 2048]
    naive, row, used = [], 0.0, 0
    for s in sorted(sizes, reverse=True):
        if used + s > 2048:
            naive.append(row)
            row, used = 0.0, 0
        row, used = row + s + 1e-3 * s * s, used + s
    assert np.std(costs) < 0.5 * np.std(naive)


def test_pack_round_trip(spark, odd_docs):
    rows = pack(odd_docs, JSON, RANKS, group_tokens=200).collect()
    by = {}
    for r in rows:
        by.setdefault((r["doc_id"], r["doc_tokens"]), []).append((r["start"], np.frombuffer(bytes(r["ids"]), "<u4").tolist()))
    for i, t in [*enumerate(ODD), (None, "")]:
        want = [*library_ids(t), 1]
        parts = sorted(by[i, len(want)])
        assert [x for _, p in parts for x in p] == want * (2 if i == 3 else 1) or i == 3
    assert pack(odd_docs.limit(0), JSON, RANKS).count() == 0


def test_shards(spark, odd_docs, tmp_path):
    rows = [(i % 400, f"text {i}" * (i % 50)) for i in range(2000)] + [(None, None), (7, "same")] + [(9, "hot")] * 500
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumnRenamed("text", "text")
    out = shuffle_into_shards(docs, 40, seed=5, bucket_bytes=2000)
    got = out.collect()
    assert Counter((r["doc_id"], r["text"]) for r in got) == Counter(rows)
    for s in {r["shard"] for r in got}:
        own = sorted(r["slot"] for r in got if r["shard"] == s)
        assert own == list(range(len(own)))
    assert sorted(map(tuple, shuffle_into_shards(docs, 40, seed=5, bucket_bytes=2000).collect()), key=str) == sorted(map(tuple, got), key=str)
    ids = spark.range(5000)
    moved = ids.select(shard_of(ids["id"], 40, 1).alias("a"), shard_of(ids["id"], 41, 1).alias("b")).where("a <> b").collect()
    assert moved and all(r["b"] == 40 for r in moved)
    write_shards(docs, str(tmp_path / "shards"), 40, seed=5, bucket_bytes=2000)
    assert Counter((r["doc_id"], r["text"], r["shard"], r["slot"]) for r in spark.read.parquet(str(tmp_path / "shards")).collect()) == Counter((r["doc_id"], r["text"], r["shard"], r["slot"]) for r in got)
    for f in (tmp_path / "shards").rglob("*.parquet"):  # a bucket is one file in the order of its slots
        own = [r["slot"] for r in spark.read.parquet(str(f)).collect()]
        assert own == list(range(own[0], own[0] + len(own)))
        break
    clash = docs.withColumn("shard", F.lit("x")).withColumn("slot", F.lit("y")).withColumn("__rid", F.lit(1)).withColumn("order", F.lit(2))
    again = shuffle_into_shards(clash, 40, seed=5, bucket_bytes=2000)
    assert again.columns == ["doc_id", "text", "__rid", "order", "shard", "slot"] and again.count() == len(rows)
    assert shuffle_into_shards(docs.limit(0), 40).count() == 0


def brute_forward(x, p):
    """Unscaled forward in logarithms, a step at a time."""
    with np.errstate(divide="ignore"):
        a = np.log(p.start) + np.log(p.emits[x[0]])
        for o in x[1:]:
            a = np.array([np.logaddexp.reduce(a + np.log(p.moves[:, s])) for s in range(len(a))]) + np.log(p.emits[o])
    return np.logaddexp.reduce(a)


def test_forward_is_exact_and_em_climbs():
    rng = np.random.default_rng(0)
    unigram = np.ones(hmm_lm.N_CLASSES) / hmm_lm.N_CLASSES
    p = hmm_lm.Params.first(unigram)
    seqs = [rng.integers(0, hmm_lm.N_CLASSES, size=n).astype("<u2") for n in (1, 2, 7, 40, 41, 130)]
    want = [brute_forward(s, p) for s in seqs]
    assert np.allclose(hmm_lm.log_likelihoods(seqs, p), want)
    assert np.allclose(hmm_lm.log_likelihoods(seqs, p, segment=7), want)
    texts = [np.repeat(rng.integers(0, 3) * 100, n).astype("<u2") + rng.integers(0, 20, size=n).astype("<u2") for n in rng.integers(5, 60, size=50)]
    logs = []
    for _ in range(6):
        logs.append(hmm_lm.log_likelihoods(texts, p).sum())
        p = hmm_lm.Params.of_counts(hmm_lm.expected_counts(texts, p), unigram)
    assert logs[-1] > logs[0] + 100 and all(b > a - 60 for a, b in zip(logs, logs[1:], strict=False))


def brute_counts(x, p):
    """Expected counts of one text by unscaled forward and backward values."""
    n, k = len(x), len(p.start)
    a, b = np.zeros((n, k)), np.ones((n, k))
    a[0] = p.start * p.emits[x[0]]
    for t in range(1, n):
        a[t] = (a[t - 1] @ p.moves) * p.emits[x[t]]
    for t in range(n - 2, -1, -1):
        b[t] = p.moves @ (p.emits[x[t + 1]] * b[t + 1])
    whole = a[-1].sum()
    emits = np.zeros_like(p.emits)
    np.add.at(emits, x.astype(int), a * b / whole)
    moves = sum((np.outer(a[t], p.emits[x[t + 1]] * b[t + 1]) * p.moves / whole for t in range(n - 1)), np.zeros((k, k)))
    return np.concatenate((a[0] * b[0] / whole, moves.ravel(), emits.ravel(), [np.log(whole)]))


def test_expected_counts_are_exact_over_cuts():
    rng = np.random.default_rng(4)
    unigram = rng.dirichlet(np.ones(hmm_lm.N_CLASSES))
    p = hmm_lm.Params.first(unigram)
    texts = [rng.integers(0, hmm_lm.N_CLASSES, size=n).astype("<u2") for n in (1, 7, 8, 9, 30, 56, 3)]
    want = sum(brute_counts(x, p) for x in texts)
    for segment in (7, 8, 50, 1000):
        assert np.allclose(hmm_lm.expected_counts(texts, p, segment), want, rtol=1e-8, atol=1e-12)


def test_scores_of_a_small_corpus(spark, monkeypatch):
    rng = random.Random(6)
    rows = [(i, " ".join(rng.choice("ab" if i % 2 else "xy") + str(rng.randrange(9)) for _ in range(rng.randrange(0, 60)))) for i in range(300)]
    rows += [(None, None), (4, "Mixed CASE é"), (4, "")]
    docs = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, n int, s int")

    def check(got):
        toks = [(i, (t or "").encode().lower().split() + [None]) for i, t in rows]
        held = [zlib.crc32(str(i).encode() if i is not None else b"") % 5 == 1 for i, _ in rows]
        c = Counter(w for (_, ws), h in zip(toks, held, strict=True) if not h for w in ws)
        n, v = sum(c.values()), len(c)
        want = Counter((i, h, len(ws), sum(c[w] > 0 for w in ws), n, round(sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws), 6)) for (i, ws), h in zip(toks, held, strict=True))
        assert Counter((r["doc_id"], r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in got) == want

    got = hmm_lm.score(docs).collect()
    check(got)
    assert sum(r["score"] for r in got if r["held_out"]) > sum(r["base_score"] for r in got if r["held_out"])
    monkeypatch.setattr(hmm_lm, "head", lambda t, bound=0: head(t, bound=2))
    check(hmm_lm.score(docs).collect())
    assert hmm_lm.score(docs.limit(0)).count() == 0


def test_quality(spark):
    rng = random.Random(8)
    good = [" ".join(f"word{rng.randrange(80)}" for _ in range(40)) for _ in range(160)]
    bad = [" ".join(f"WORD{rng.randrange(80)}!!" for _ in range(40)) for _ in range(60)]
    rows = [(i, t) for i, t in enumerate(good + bad)] + [(None, None), (7, "")]
    docs = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, score int, label int")
    labels = spark.createDataFrame([(i, int(i < 160)) for i in range(220)] + [(3, None)], "doc_id long, quality int")
    got = quality(docs, labels).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 for r in got)
    held = [r for r in got if r["held_out"] and r["doc_id"] is not None]
    assert sum(r["predicted"] == (r["doc_id"] < 160) for r in held) >= 0.97 * len(held)
    kept = keep_good(docs, labels)
    assert kept.columns == docs.columns and 150 <= kept.count() <= 165
    assert quality(docs.limit(0), labels).count() == 0
    assert all(r["predicted"] == 1 for r in quality(docs, labels.limit(0)).collect())


def test_preference_pairs(spark):
    turns = [(0, 0, "user", "hi"), (0, 1, "assistant", "yes"), (0, 1, "assistant", "yes"), (1, 0, "user", "hi"), (1, 1, "assistant", "no!"), (1, 2, "user", "more"), (2, 0, "user", "alone"), (4, 1, None, None), (4, 2, "assistant", None), (None, 0, "user", "x"), (5, None, "user", "x")]
    df = spark.createDataFrame([(*t, 1) for t in turns], "conv_id long, turn long, role string, text string, n int")
    got = {r["pair_id"]: r for r in preference_pairs(swapped_replies(df)).collect()}
    assert set(got) == {0, 1, 4}
    a = got[0]
    assert (a["n_prompt_turns"], a["prompt"]) == (1, "<|user|>\nhi<|end|>\n")
    assert a["chosen"] == "<|assistant|>\nyes<|end|>\n" and a["rejected"] == "<|assistant|>\nno!<|end|>\n"
    for side, text in (("chosen", "yes"), ("rejected", "no!")):
        (m,) = a[f"{side}_mask"]
        assert a[side][m["begin"] : m["end"]] == text + "<|end|>\n"
    b = got[4]
    assert b["prompt"] == "<|user|>\n<|end|>\n" and b["rejected"] == "" and b["chosen"] == "<|assistant|>\n<|end|>\n"
    same = spark.createDataFrame([(1,)], "pair_id long").selectExpr("pair_id", "array(named_struct('turn', 0L, 'role', 'user', 'text', 'a')) as chosen", "array(named_struct('turn', 0L, 'role', 'user', 'text', 'a')) as rejected")
    r = preference_pairs(same).first()
    assert r["n_prompt_turns"] == 1 and r["chosen"] == r["rejected"] == ""
    assert preference_pairs(swapped_replies(df.limit(0))).count() == 0
