import random

from pyspark.sql import functions as F

from quadindex.llm.decontam import Items, drop_leaks, leaks, limit_of, words


def plain_best(item, text):
    """Edit distance of item to the best passage of text (words), by the textbook recurrence."""
    row = list(range(len(item) + 1))
    best = row[-1]
    for t in text:
        new = [0]
        for j, w in enumerate(item):
            new.append(min(row[j + 1] + 1, new[j] + 1, row[j] + (w != t)))
        row = new
        best = min(best, row[-1])
    return best


def corpus(seed, n_items=12, n_docs=60):
    rng = random.Random(seed)
    common, rare = ["the", "of", "and", "a"], [f"w{i}" for i in range(3000)]

    def prose(n):
        return [rng.choice(common) if rng.random() < 0.4 else rng.choice(rare) for _ in range(n)]

    items = [(i, " ".join(prose(rng.randrange(5, 60)))) for i in range(n_items)]
    docs = []
    for d in range(n_docs):
        text = prose(rng.randrange(0, 400))
        for i, t in rng.sample(items, 2) if d % 2 else []:
            own = t.split()
            for _ in range(rng.randrange(limit_of(len(own), 0.8) + 3)):
                p, kind = rng.randrange(max(1, len(own))), rng.randrange(3)
                own[p : p + (kind != 1)] = [] if kind == 2 else [rng.choice(rare)]
            at = rng.randrange(len(text) + 1)
            text[at:at] = own
        docs.append((d, " ".join(text)))
    return items, docs


def test_search_reaches_recall_and_never_lies():
    wanted = got_n = 0
    for seed in range(4):
        items, docs = corpus(seed)
        found = {(d, i): x for d, i, _, x, _ in Items(items, 0.8, 0.99).matches([t for _, t in docs])}
        truth = {}
        for d, t in docs:
            for i, x in items:
                m = words(x)
                b = plain_best(m, words(t))
                if b <= limit_of(len(m), 0.8):
                    truth[d, i] = b
        assert all(k in truth for k in found)
        assert all(found[k] >= truth[k] for k in found)
        wanted += len(truth)
        got_n += len(set(truth) & set(found))
    assert wanted > 80 and got_n >= 0.97 * wanted


def test_short_items_are_found_exactly():
    """Limits of one edit and none: halves, without chance."""
    rng = random.Random(1)
    items = [(i, " ".join(f"w{rng.randrange(50)}" for _ in range(n))) for i, n in enumerate([2, 3, 4, 5, 6, 7, 8, 9] * 3)]
    docs = []
    for i, t in items:
        own = t.split()
        if len(own) > 4:
            own[rng.randrange(len(own))] = "new"
        docs.append(" ".join([f"w{rng.randrange(50)}" for _ in range(30)] + own + ["tail"]))
    found = {(d, i): x for d, i, _, x, _ in Items(items, 0.8, 0.99, min_words=1).matches(docs)}
    truth = {(d, i): plain_best(words(t), words(x)) for d, x in enumerate(docs) for i, t in items}
    assert found == {k: v for k, v in truth.items() if v <= limit_of(len(words(items[k[1]][1])), 0.8)}


def test_one_block_after_the_other(spark, monkeypatch):
    import quadindex.llm.decontam as m

    items, docs = corpus(9)
    bench, df = spark.createDataFrame(items, "item_id long, text string"), spark.createDataFrame(docs, "doc_id long, text string")
    want = {tuple(r) for r in leaks(df, bench).select("doc_id", "item_id", "edits").collect()}
    monkeypatch.setattr(m, "BLOCK_WORDS", 20)
    assert len(list(m.benchmark_blocks(bench, 0.8, 0.99))) > 3
    got = {tuple(r) for r in leaks(df, bench).select("doc_id", "item_id", "edits").collect()}
    assert len(got ^ want) <= 0.05 * len(want)


def test_tables_and_odd_rows(spark):
    bench = spark.createDataFrame([(1, "One two three four five six"), (2, None), (3, "too short"), (4, "one TWO three four five six!"), (None, "alpha beta gamma delta epsilon zeta")], "item_id long, text string")
    docs = spark.createDataFrame([(1, "x one, two three four five six y", 1), (1, "x one, two three four five six y", 1), (2, None, 2), (None, "alpha beta gamma delta epsilon zeta", 3), (4, "", 4), (5, "one two three 4 five six", 5), (6, "one two 3 4 five six", 6)], "doc_id long, text string, item_id int").withColumns({"__text": F.lit("t"), "doc": F.lit(1)})
    got = sorted((r["doc_id"] or 0, r["item_id"] or 0, r["edits"]) for r in leaks(docs, bench).collect())
    assert got == [(0, 0, 0), (1, 1, 0), (1, 1, 0), (1, 4, 0), (1, 4, 0), (5, 1, 1), (5, 4, 1)]
    kept = drop_leaks(docs, bench)
    assert kept.columns == docs.columns and sorted(r["item_id"] for r in kept.collect()) == [2, 4, 6]
    assert leaks(docs.limit(0), bench).count() == 0 and leaks(docs, bench.limit(0)).count() == 0 and drop_leaks(docs, bench.limit(0)).count() == 7
