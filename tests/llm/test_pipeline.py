import random

import corpus_pipeline


def test_stages_and_run(spark, tmp_path):
    rng = random.Random(5)
    words = [f"word{i}" for i in range(600)]

    def prose(n):
        return "\n".join(" ".join(rng.choice(words) for _ in range(12)) for _ in range(n))

    rows = [(i, prose(6), "en", f"src{i % 3}", 0) for i in range(80)]
    rows += [(200 + i, " ".join(f"{rng.choice(words).upper()}!!" for _ in range(60)), "en", "src1", 0) for i in range(30)]
    item = " ".join(rng.choice(words) for _ in range(20))
    rows += [(300, prose(3) + "\n" + item + "\n" + prose(2), "en", "src0", 0), (301, rows[4][1], "en", "src0", 0), (302, None, None, None, None)]
    d = tmp_path
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").coalesce(2).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(i, int(i < 200), 0) for i, *_ in rows if i < 300], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns, seen = docs.columns, {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, str(d))
        if k + 1 < len(corpus_pipeline.STAGES):
            assert out.columns == columns
        out.write.parquet(f"{d}/out{k}")
        docs = spark.read.parquet(f"{d}/out{k}")
        seen[name] = {r["doc_id"] for r in docs.select("doc_id").collect()}
    assert not any(200 <= i < 300 for i in seen["quality_classifier"]) and set(range(80)) <= seen["quality_classifier"]
    # one of the two copies loses all lines to the other and goes
    assert len({4, 301} & seen["line_dedup"]) == 1 and set(range(80)) - {4} <= seen["line_dedup"]
    assert seen["simhash_near_dedup"] >= set(range(80)) - {4}
    assert 300 in seen["simhash_near_dedup"] and 300 not in seen["benchmark_decontamination"]
    assert seen["packing"] == seen["benchmark_decontamination"]
    assert corpus_pipeline.run(spark, str(d)).count() == docs.count()
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "line_dedup", "simhash_near_dedup", "benchmark_decontamination", "packing"]
