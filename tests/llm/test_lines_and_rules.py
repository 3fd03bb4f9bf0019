import math
import random
import re
from collections import Counter

from quadindex.llm.line_dedup import dedup_lines
from quadindex.llm.quality_rules import GRID, RULES, allowed, cutoffs, judged

WS = re.compile(r"[^\x20\x09-\x0D]+")


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a):
        new = [i + 1]
        for j, y in enumerate(b):
            new.append(min(row[j + 1] + 1, new[j] + 1, row[j] + (x != y)))
        row = new
    return row[-1]


def test_lines_keep_one_of_each_group(spark):
    rng = random.Random(2)
    prose = [" ".join(f"word{rng.randrange(500)}" for _ in range(60)) for _ in range(30)]
    near = prose[0].replace("word", "word", 1) + " tail"
    texts = [
        (0, "\n".join(prose[:5])),
        (1, "\n".join([prose[1].upper(), "short line", prose[6]])),
        (2, prose[6]),
        (3, None),
        (4, ""),
        (5, "\n\nshort line\n" + prose[7] + "\n" + prose[7]),
        (6, near),
        (None, prose[8]),
        (6, prose[9]),
        (6, prose[9]),
    ]
    docs = spark.createDataFrame([(i, t, len(t or ""), 1, 2) for i, t in texts], "doc_id long, text string, n_chars int, pos int, h long").coalesce(1)
    rows = dedup_lines(docs).collect()
    assert len(rows) == len(texts)
    got = Counter((r["doc_id"], r["text"], r["n_dropped"], r["emptied"]) for r in rows)
    want = Counter(
        [
            (0, "\n".join(prose[:5]), 0, False),
            (1, "\n".join(["short line", prose[6]]), 1, False),
            (2, "", 1, True),
            (4, "", 0, False),
            (5, "\n\n" + prose[7], 2, False),
            (None, prose[8], 0, False),
            (6, prose[9], 0, False),
            (6, "", 1, True),
        ]
    )
    assert all(got[k] >= n for k, n in want.items())
    assert got[3, None, 0, None] == 1 or got[3, None, 0, False] == 1
    # a word more is one edit of 61: the near line goes, its row's first line stays
    assert edit(near.split(), prose[0].split()) <= 0.2 * len(near.split())
    assert sum(r["doc_id"] == 6 and r["text"] == "" and r["n_dropped"] == 1 for r in rows) == 2
    assert all(r["n_chars"] == len(r["text"] or "") for r in rows)
    assert dedup_lines(docs.limit(0)).count() == 0


def test_fingerprints_are_weighted_majorities(spark):
    import xxhash

    import quadindex.llm.line_dedup as m

    rng = random.Random(3)
    texts = [" ".join("x" * rng.randrange(1, 12) + str(rng.randrange(99)) for _ in range(n)) for n in (5, 6, 40, 1023, 1024, 3000)]
    rows = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "__rid long, text string")
    got = {r["first_rid"]: r["fp"] & (2**64 - 1) for r in m.classes(rows).collect()}

    def vote(words):
        u = [min(len(w) ** 2 // 4, m.HEAVIEST) for w in words]
        h = [xxhash.xxh64_intdigest(w, 42) for w in words]
        return sum(1 << b for b in range(64) if 2 * sum(k for k, x in zip(u, h, strict=True) if x >> b & 1) > sum(u))

    for i, t in enumerate(texts):
        w = t.split(" ")
        parts = [vote(w[k : k + m.PIECE]) for k in range(0, len(w), m.PIECE)]
        want = parts[0]
        if len(parts) > 1:
            later = sorted(x - (1 << 64) if x >> 63 else x for x in parts[1:])
            want ^= (later[0] if later[0] == later[-1] else later[0] ^ later[-1]) & (2**64 - 1)
        assert got[i] == want


def test_hot_variants_of_one_line(spark, monkeypatch):
    import quadindex.llm.line_dedup as m

    rng = random.Random(9)
    base = [f"w{rng.randrange(900)}" for _ in range(200)]
    lines = [" ".join(base)] * 3
    for k in range(120):
        own = list(base)
        own[rng.randrange(200)] = f"edit{k}"
        lines.append(" ".join(own))
    rng.shuffle(lines)
    docs = spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string").coalesce(1)

    def kept():
        return sorted(r["doc_id"] for r in dedup_lines(docs).collect() if r["text"])

    plain = kept()
    monkeypatch.setattr(m, "SMALL", 4)
    assert kept() == plain and len(plain) < 40


def test_all_pairs_of_the_wanted_similarity_are_linked(spark, monkeypatch):
    import quadindex.llm.line_dedup as m

    rng = random.Random(12)
    texts = []
    for n in [5, 6, 7, 9, 10, 14, 15, 20, 20, 33, 50, 50, 100] * 4:
        base = [f"{rng.choice('abc') * rng.randrange(1, 5)}{rng.randrange(40)}" for _ in range(n)]
        texts.append(base)
        for edits in (n // 10, n // 5, n // 5, n // 5 + 1):
            own = list(base)
            for at in rng.sample(range(n), edits):
                kind = rng.randrange(4)
                own[at] = own[at] if kind == 3 else f"{own[at]} new{rng.randrange(9)}" if kind == 2 else "" if kind == 1 and n > 9 else f"x{rng.randrange(99)}"
            texts.append(" ".join(own).split())
    texts = sorted({" ".join(t) for t in texts if len(t) >= m.MIN_WORDS})
    words = [t.split() for t in texts]
    size = [len(w) for w in words]
    want = set()
    for i, a in enumerate(words):
        for j in range(i):
            room = int(0.2 * max(size[i], size[j]) + 1e-9)
            if abs(size[i] - size[j]) <= room and sum((Counter(a) - Counter(words[j])).values()) <= room and edit(a, words[j]) <= room:
                want.add((j, i))
    rows = spark.createDataFrame(list(enumerate(texts)), "__rid long, text string").coalesce(1)

    def linked(sketch):
        table = m.written(m.signed(rows, sketch), "signed")
        at = {r["h"]: r["__rid"] for r in table.collect()}
        return {tuple(sorted((at[r["a"]], at[r["b"]]))) for r in m.linked(rows, table, 0.8).collect()}

    monkeypatch.setattr(m, "SMALL", 1000)
    assert len(want) > 100 and linked(None) == want
    found = linked(m.SKETCH)
    assert found <= want and len(found) >= 0.98 * len(want)
    # crowds emit fewer pairs, which connect the same lines
    monkeypatch.setattr(m, "SMALL", 2)
    assert linked(None) <= want and groups(linked(None)) == groups(want)


def test_no_pair_at_the_limit_is_lost(spark):
    """Every fifth word differs: few grams are left in common, and a sketch of the smallest misses some of these pairs."""
    import quadindex.llm.line_dedup as m

    rng = random.Random(3)
    texts = []
    for _ in range(60):
        base = [f"w{rng.randrange(10**6)}" for _ in range(50)]
        texts += [" ".join(base), " ".join(f"x{rng.randrange(10**6)}" if i % 5 == 4 else w for i, w in enumerate(base))]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    lost = {n: dedup_lines(docs, **n_).where("n_dropped = 1").count() for n, n_ in (("all", {}), ("sketch", {"sketch": m.SKETCH}))}
    assert lost["all"] == 60 > lost["sketch"]


def test_keys_are_few_and_one_survives_all_edits(spark):
    import quadindex.llm.line_dedup as m

    rng = random.Random(8)
    texts = []
    for n in [*range(5, 45), 60, 99, 100]:
        for longest in (1, 3, 14):
            base = [rng.choice("abcdefgh") * rng.randrange(1, longest + 1) + rng.choice("äxyz") for _ in range(n)]
            low, high = range(4, n + n // 4, 5), range(4, n, 5)
            grown = list(base)
            for at in low:
                grown.insert(at, "inserted" * 2)
            cut = [w for i, w in enumerate(base) if i not in high]
            texts += [base, grown, [f"substituted{i}" if i in high else w for i, w in enumerate(base)], base, cut if len(cut) >= 5 else base]
    rows = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "__rid long, text string").coalesce(1)
    keys = {r["__rid"]: set(r["keys"]) for r in m.signed(rows).collect()}
    for i in range(0, len(texts), 5):
        for j in range(1, 5):
            a, b = texts[i], texts[i + j]
            if edit(a, b) <= max(len(a), len(b)) // 5:
                assert keys[i] & keys[i + j], (a, b)
    many = [i for i in range(0, len(texts), 5) if max(map(len, texts[i])) > 10]
    assert sum(len(keys[i]) for i in many) < 0.6 * sum(len(texts[i]) for i in many)


def test_keys_are_the_longest_pairs_and_no_more_than_edits_destroy(spark):
    import quadindex.llm.line_dedup as m

    rng = random.Random(21)
    texts = [[rng.choice("abcdef") * rng.randrange(1, 9) + str(i) for i in range(n)] for n in (5, 9, 14, 58, 200)]
    # a frequent short pair after each long first word is no key while longer pairs are left
    texts.append([w for i in range(30) for w in ("longfirstword", "a", f"secondword{i}")])
    rows = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "__rid long, text string").coalesce(1)
    keys = {r["__rid"]: r["keys"] for r in m.signed(rows).collect()}
    for i, t in enumerate(texts[:-1]):
        n = len(t)
        assert len(keys[i]) == max(2 * ((n + d) // 5) - d for d in range(n // 4 + 1)) + 1
        assert keys[i] == sorted(keys[i])
    assert len(keys[len(texts) - 1]) == 30  # 29 pairs "secondword.. longfirstword", then "longfirstword a", which is one key


def groups(pairs):
    up = {}

    def top(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in pairs:
        up[top(a)] = top(b)
    out = {}
    for x in list(up):
        out.setdefault(top(x), set()).add(x)
    return {frozenset(g) for g in out.values()}


def test_white_space_makes_no_other_line(spark):
    import quadindex.llm.line_dedup as m

    texts = ["one two three four five", "one two three four five\r", "\tone  two\tthree four five ", "One two\x0bthree \x0c four five"]
    rows = spark.createDataFrame(list(enumerate(texts)), "__rid long, text string").coalesce(1)
    signed = m.signed(rows).collect()
    assert len({r["h"] for r in signed}) == 1 and m.dedup_lines(rows.withColumnRenamed("__rid", "emptied")).where("text = ''").count() == 3 and [(r["__rid"], r["size"]) for r in signed] == [(i, 5) for i in range(4)]


def test_base_measures_and_verdict(spark):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(300)]
    rows, labels = [], []
    for i in range(700):
        n = rng.choice([0, 3, 49, 50, 120])
        w = [rng.choice(words) for _ in range(n)]
        if i % 7 == 0:
            w = w[: n // 2] * 2
        bad = i % 10 == 3
        t = (" %% " if bad else " ").join(w) + rng.choice(["", "\n", "\nsame line\nsame line", " \t a\x0bb\x85c "])
        rows.append((i, t if i else None, rng.choice(["en", "de", None])))
        labels.append((i, 0 if bad else 1))
    rows += [(None, "x " * 60, "en"), (5, rows[5][1], "en")]
    docs = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, lang string, n_words int, w int")
    lab = spark.createDataFrame(labels, "doc_id long, quality int")
    got = judged(docs, lab).collect()
    assert len(got) == len(rows)
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], []).append(r)
    for i, t, _ in rows:
        w = WS.findall(t or "")
        g = Counter(zip(w, w[1:], w[2:], strict=False))
        rep = {k + j for k, x in enumerate(zip(w, w[1:], w[2:], strict=False)) if g[x] > 1 for j in range(3)}
        lines = [x for x in (t or "").split("\n") if WS.search(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(rep))
        assert any((r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want for r in by[i])
    assert all(r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"]) for r in got)
    assert not any(r["kept"] and r["base_failed"] for r in got)
    assert judged(docs.limit(0), lab).count() == 0
    unlabelled = judged(docs, lab.limit(0)).collect()
    assert all(r["kept"] == (not r["base_failed"]) for r in unlabelled)


def test_allowed_rejections_are_exact(spark):
    def plain(n, a, d):
        k, c = -1, 0.0
        for i in range(n + 1):
            c += math.comb(n, i) * a**i * (1 - a) ** (n - i)
            if c > d:
                return k
            k = i
        return k

    cases = [(n, a, d) for n in (0, 1, 10, 200, 900) for a in (0.01, 0.1) for d in (0.001, 0.05)]
    for n, a, d in cases:
        got = spark.range(1).select(allowed(f"{n}L", a, f"{d}D").alias("k")).first()["k"]
        # beyond the mean no count is of use, so the search stops there
        assert got == min(plain(n, a, d), int(n * a) + 1), (n, a, d)


def test_cutoffs_bound_the_rejected(spark):
    rng = random.Random(1)
    rows = [(i, "en", 100, 500, int(500 * min(1.0, abs(rng.gauss(0, 0.05)))), 0, 0, 10, 20, False) for i in range(5000)]
    cols = "doc_id long, stratum string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_capitals long, base_failed boolean"
    df = spark.createDataFrame(rows, cols)
    lab = spark.createDataFrame([(i, 1) for i in range(5000)], "doc_id long, quality int")
    cut = cutoffs(df, lab, alpha=0.05, delta=0.05).first()["cutoff"]
    assert set(cut) == set(RULES)
    gone = sum(math.ceil(r[4] / 500 * GRID) / GRID > cut["symbols"] for r in rows)
    assert 0 < gone <= 0.05 / len(RULES) * 5000
