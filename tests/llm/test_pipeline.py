"""The pipeline on documents whose fate is known."""

import corpus_pipeline


def test_stages(spark, tmp_path):
    rows = [(r.doc_id, r.text, r.lang, r.source, r.n_chars) for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").limit(60).collect()]
    item = spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet").first().text
    passage = "\n".join(f"this line number {i} of a passage that repeats in two documents word for word" for i in range(5))
    extra = [
        (900_001, None, None, "s", 0), (900_002, "!!! 123", "en", "s", 7),
        (900_003, "first of two\n" + passage, "en", "s", 1), (900_004, "and the other of them\n" + passage + "\nwith an own end", "en", "s", 1),
        (900_005, "it was said before that " + item, "en", "s", 1),
    ]
    d = str(tmp_path)
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame(rows + extra, schema).write.parquet(f"{d}/documents.parquet")
    spark.read.parquet("/root/testdata/sf0.001/benchmark.parquet").write.parquet(f"{d}/benchmark.parquet")
    docs, seen = spark.read.parquet(f"{d}/documents.parquet"), {}
    for name, step in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.stage(step(spark, docs, d), name)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        seen[name] = {r.doc_id: r.text for r in docs.collect()}
    assert not {900_001, 900_002} & set(seen["language_id"])
    assert seen["line_dedup"][900_003].endswith(passage) and seen["line_dedup"][900_004] == "and the other of them\nwith an own end"
    assert len(seen["simhash_dedup"]) <= len(seen["line_dedup"])
    assert 900_005 in seen["simhash_dedup"] and 900_005 not in seen["decontaminate"]
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, d)
    assert {r.doc_id for r in packed.select("doc_id").distinct().collect()} == set(seen["decontaminate"])
