import random

from pyspark.sql import functions as F

import corpus_pipeline
from wedgeworks.llm import stages


def test_pipeline_on_whole_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = corpus_pipeline.run(spark, "/root/testdata/sf0.001").toPandas()
    ids = set(got.doc_id)
    texts = {r.doc_id: r.text for r in docs.collect()}
    copies: dict[str, list[int]] = {}
    for k, t in texts.items():
        copies.setdefault(t, []).append(k)
    assert all(len(ids & set(v)) <= 1 for v in copies.values())
    assert len(ids) > 0.7 * len(copies)
    assert got.groupby("sequence_id").length.sum().max() <= 2048


def test_each_stage_on_planted_rows(spark):
    r = random.Random(7)
    word = lambda: "".join(r.choice("abcdefghijklm") for _ in range(5))
    clean = [(i, "\n".join(" ".join(word() for _ in range(12)) for _ in range(5)), ["en", "de"][i % 2], "s", 0) for i in range(40)]
    passage = " ".join(word() for _ in range(70))
    rows = [*clean, (100, clean[0][1], "en", "s", 0), (101, clean[1][1].replace("a", "b", 1), "de", "s", 0), (102, "123 456", "en", "s", 0), (103, None, None, None, 0)]
    rows += [(110 + i, " ".join(word() for _ in range(40)) + " " + passage + " " + " ".join(word() for _ in range(40)), "en", "t", 0) for i in range(3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    tables = [docs]
    for _, stage in corpus_pipeline.STAGES:
        tables.append(spark.createDataFrame(stage(spark, tables[-1], "").toPandas()))
    for t in tables[1:-1]:
        assert t.columns == docs.columns
    ids = [{x.doc_id for x in t.collect()} for t in tables]
    assert not ids[1] & {102, 103} and 100 in ids[1]
    assert ids[5] == set(range(40)) | {110, 111, 112}
    last = {x.doc_id: x.text for x in tables[4].collect()}
    assert sum(passage in t for t in last.values()) == 1
    assert all(last[i] == clean[i][1] for i in range(40))


def test_stages_take_empty_tables(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, "").count() == 0
    assert stages.recounted(docs.drop("n_chars")).select(F.lit(1)).count() == 0
