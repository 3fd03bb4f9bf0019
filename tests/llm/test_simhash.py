import random
import re

import numpy as np
import xxhash
from pyspark.sql import functions as F

from quadindex.llm.components import connected_components
from quadindex.llm.simhash_dedup import drop_near_duplicates, fingerprint, near_duplicates, similar_fingerprints


def plain_fingerprint(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", low)
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def plain_components(nodes, linked):
    parent = {n: n for n in nodes}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in linked:
        a, b = root(a), root(b)
        parent[max(a, b)] = min(a, b)
    return {n: root(n) for n in nodes}


def test_fingerprint_matches_plain():
    for t in ["", " \t\n", "One", "a b c", "a b c d", "Ä Á a b c\x85d e f", "x " * 500, "the quick brown fox jumps over the lazy dog " * 9]:
        assert fingerprint(t) == plain_fingerprint(t)


def test_near_duplicates_against_brute_force(spark):
    rng = random.Random(3)
    words = [f"w{i}" for i in range(400)]
    rows = [(None, "null id"), (900, None), (901, ""), (902, "  "), (903, "same words here"), (904, "same words here"), (905, "SAME words here")]
    for g in range(12):
        base = [rng.choice(words) for _ in range(rng.randrange(40, 300))]
        for k in range(rng.randrange(1, 30)):
            own = list(base)
            for _ in range(k % 4):
                own[rng.randrange(len(own))] = "edit"
            rows.append((g * 50 + k, " ".join(own)))
    rows.append(rows[-1])
    docs = spark.createDataFrame([(i, t, 0, "x") for i, t in rows], "doc_id long, text string, fp int, component_id string").withColumn("__rid", F.lit("own")).withColumn("__doc", F.lit(1))
    got = near_duplicates(docs).collect()
    assert len(got) == len(rows)
    fps = [plain_fingerprint(t) for _, t in rows]
    by_rid = {r["__rid"]: r for r in got}
    order = [by_rid[k] for k in sorted(by_rid)]
    assert [r["fp"] & (2**64 - 1) for r in order] == fps
    pairs = [(i, j) for i in range(len(rows)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 4]
    root = plain_components(range(len(rows)), pairs)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[root[i]] = min(d, least.get(root[i], d))
    assert [r["component_id"] for r in order] == [least.get(root[i]) for i in range(len(rows))]
    assert sum(r["keep"] for r in got) == len(set(root.values()))
    assert drop_near_duplicates(docs).columns == docs.columns
    assert drop_near_duplicates(docs).count() == len(set(root.values()))
    assert near_duplicates(docs.limit(0)).count() == 0


def test_heavy_key_is_dealt_over_chunks(spark, monkeypatch):
    import quadindex.llm.simhash_dedup as m

    monkeypatch.setattr(m, "MAX_GROUP", 40)
    rng = random.Random(5)
    fps = {rng.getrandbits(64) for _ in range(50)}
    for c in [rng.getrandbits(64) for _ in range(4)]:
        fps |= {c ^ sum(1 << rng.randrange(64) for _ in range(rng.randrange(4))) & (2**64 - 1) for _ in range(120)}
    fps = sorted(fps)
    signed = np.array(fps, dtype=np.uint64).view(np.int64).tolist()
    df = spark.createDataFrame([(x,) for x in signed], "fp long")
    want = plain_components(signed, [(signed[i], signed[j]) for i in range(len(fps)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 4])
    for blocks in (None, 5, 8):
        got = {(r["a"], r["b"]) for r in similar_fingerprints(df, blocks=blocks).collect()}
        assert plain_components(signed, got) == want


def test_components_of_paths_and_stars(spark):
    rng = random.Random(1)
    edges = [(i, i + 1) for i in range(100, 160)] + [(500, 501 + i) for i in range(60)] + [(rng.randrange(1000, 1100), rng.randrange(1000, 1100)) for _ in range(70)]
    edges += [(7, 7), (8, 9), (9, 8)]
    edges = [e for e in edges if e[0] != e[1]]
    want = plain_components({x for e in edges for x in e}, edges)
    got = connected_components(spark.createDataFrame([*edges, (7, 7)], "a long, b long"))
    assert {r["node"]: r["component"] for r in got.collect()} == want
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_pivots_discard_most_pairs_of_a_key_and_no_link():
    """Fingerprints that share two of six blocks, as under one key: the triangle inequality alone leaves few pairs to verify."""
    from quadindex.llm.simhash_dedup import _table, pivots

    rng = np.random.default_rng(5)
    fp = rng.integers(0, 1 << 63, size=400, dtype=np.uint64) & np.uint64((1 << 42) - 1)
    fp[200:] = fp[:200] ^ (np.uint64(1) << rng.integers(0, 42, size=200, dtype=np.uint64))
    table = _table(fp, pivots()).astype(int)
    a, b = np.triu_indices(len(fp), 1)
    left = (np.abs(table[:, a] - table[:, b]) <= 4).all(axis=0)
    near = np.bitwise_count(fp[a] ^ fp[b]) <= 4
    assert near.sum() >= 200 and left[near].all()
    assert left.sum() - near.sum() < 0.02 * (~near).sum()
