import itertools

import numpy as np
from wedgeworks import _tokenizer_assets
from pyspark.sql import functions as F

from wedgeworks.llm import langid

PATH = _tokenizer_assets.path("piece_bpe_32k.model")


def all_cuts(text):
    for marks in itertools.product([0, 1], repeat=len(text) - 1):
        at = [0, *(i + 1 for i, m in enumerate(marks) if m), len(text)]
        yield [text[a:b] for a, b in zip(at, at[1:])]


def test_forward_sums_all_segmentations():
    pieces = langid.vocabulary(PATH)
    rng = np.random.default_rng(0)
    p = rng.random((2, len(pieces) + 1)) * 1e-2
    model = langid.Model(["a", "b"], pieces, np.log(p), np.zeros(2))
    words = ["the", "aimenter", "日本x", "ß", "unzeit"]
    got = model.word_scores(words)
    for w, row in zip(words, got):
        text = langid.BEGIN + w
        for k in range(2):
            total = 0.0
            for cut in all_cuts(text):
                ids = [pieces.get(c, 0 if len(c) == 1 else None) for c in cut]
                if all(i is not None for i, c in zip(ids, cut)):
                    total += np.prod(p[k, ids])
            assert np.isclose(np.exp(row[k]), total)
        assert np.allclose(langid.log_forward(text, pieces, np.log(p)), row)
    assert np.isfinite(model.word_scores(["x" * 3000])).all()


def test_accuracy_on_held_out_rows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = langid.identify(docs, PATH).join(docs, "doc_id").where("held_out")
    right, all_rows = got.agg(F.sum((F.col("lang") == F.col("lang_pred")).cast("int")), F.count("*")).first()
    assert all_rows > 200 and right / all_rows > 0.97


def test_odd_rows(spark):
    rows = [(i, w, lang, "q") for i, (w, lang) in enumerate([("the house of the", "en"), ("das haus der", "de")] * 20)]
    rows += [(100, None, "en", "q"), (101, "", "en", ""), (102, "12 34 ²", "de", None), (103, "the of", None, "x"), (103, "the of", None, "x"), (None, "haus " * 20000, None, "x"), (105, "h" * 20000, "xx", "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, score string")
    got = {r.doc_id: r for r in langid.identify(docs, PATH).collect()}
    assert [got[i].lang_pred for i in (100, 101, 102)] == ["und"] * 3 and got[102].score == 0
    assert got[103].lang_pred == "en" and got[None].lang_pred == "de" and 0 <= got[105].score <= 1
    assert langid.identify(docs.limit(0), PATH).count() == 0


def test_a_worker_holds_little_at_a_time():
    """A group of 3 MB of new words: what lies in memory beside the texts is bounded by the words taken together and the parts kept."""
    import random
    import tracemalloc

    import pyarrow as pa

    pieces = langid.vocabulary(PATH)
    r = random.Random(1)
    texts = [" ".join("".join(r.choices("abcdefghij", k=7)) for _ in range(4_000)) if i % 10 else None for i in range(100)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(100)), pa.array(texts)], ["doc_id", "text"])
    flat = np.log(np.full((4, len(pieces) + 1), 1 / (len(pieces) + 1)))
    model = langid.Model(list("abcd"), pieces, flat, np.zeros(4), most=50_000)
    got = []
    tracemalloc.start()
    for part, some in langid.pieces_of(batch, 1):
        assert len(some) == len(part) and sum(map(len, some[:-1])) < langid.GROUP
        got += model.predict(some)[0]
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert [x == langid.UNDECIDED for x in got] == [t is None for t in texts]
    assert peak < 80e6, peak
