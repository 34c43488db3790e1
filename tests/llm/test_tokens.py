import random
import zlib

import numpy as np
from wedgeworks import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from wedgeworks.llm import bpe, packing

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
ODD = [" ", "  ", "\n", "\t ", "\x1c", "\x85", "　", "'ll", "<|endoftext|>", "日", "😀", "aaaa", "\r\n", "²", "ñ", "\xa0", " \n b"]


@pytest.fixture(scope="module")
def texts():
    r = random.Random(1)
    letters = [*"aabcde .,'0123sétüß<|>", *ODD]
    made = ["".join(r.choice(letters) for _ in range(r.randint(0, 60))) for _ in range(4000)]
    return [*made, "", " ", "  a", "x" * 5000, "ab" * 3000, " a" * 3000]


@pytest.fixture(scope="module")
def library(texts):
    t = Tokenizer.from_file(PATH)
    return t, [e.ids for e in t.encode_batch(texts, add_special_tokens=False)]


def test_pair_index_gives_the_ids_of_the_library(texts, library):
    t, want = library
    encoder, _ = bpe.memo_of(PATH)
    got = dict(bpe.encoded(texts, PATH))
    for i, ids in enumerate(want):
        assert np.frombuffer(got[i], "<u4").tolist() == ids, texts[i]
        assert encoder.decode(got[i]) == t.decode(ids, skip_special_tokens=False)


def test_packing_engine_gives_the_ids_of_the_library(texts, library):
    encoder = packing.encoder_of(PATH)
    for text, ids in zip(texts, library[1]):
        assert encoder.encode_to_numpy(text, allowed_special="all").tolist() == ids, text


def test_encode_decode_of_odd_rows(spark):
    rows = [(1, None, "x"), (2, "", "y"), (3, "a b<|endoftext|> c", "z"), (3, "a b<|endoftext|> c", "z"), (None, "q", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, ids string")
    got = bpe.encode_decode(df, PATH).collect()
    assert sorted(r.decoded for r in got) == ["", "", "a b<|endoftext|> c", "a b<|endoftext|> c", "q"]
    assert bpe.digests(df, PATH).where("n_tokens = 0").count() == 2
    assert bpe.digests(df.limit(0), PATH).count() == 0


def test_best_fit_is_best_fit():
    r = random.Random(3)
    for most in (1, 3, 50):
        bins, free = packing.BestFit(64, most), []
        for _ in range(400):
            n = r.randint(1, 64)
            number, offset = bins.place(n)
            still = [(f, b) for f, b in free if f >= n]
            if still:
                f = min(still)[0]
                assert 64 - offset == f and (f, number) in free
                free.remove((f, number))
            else:
                assert offset == 0
                if len(free) == most:
                    fullest = min(free)[0]
                    free.remove(next((f, b) for f, b in free if f == fullest and b not in bins.by_free[fullest]))
                f = 64
            if f - n:
                free.append((f - n, number))
            assert sorted(b for _, b in free) == sorted(b for level in bins.by_free for b in level)


def test_packing_rows(spark):
    r = random.Random(5)
    rows = [(i, " ".join(r.choice(["uno", "zwei", "trois"]) for _ in range(r.choice([0, 3, 700, 5000])))) for i in range(200)]
    rows += [(7, None), (None, "a"), (8, "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as length", "2 as slot", "text as copy")
    got = packing.best_fit(df, PATH).toPandas()
    t = Tokenizer.from_file(PATH)
    for doc_id in (0, 1, 50):
        ids = [*t.encode(rows[doc_id][1], add_special_tokens=False).ids, 0]
        mine = got[got.doc_id == doc_id].sort_values("piece")
        assert mine.length.sum() == len(ids)
        for p in mine.itertuples():
            assert p.ids_crc32 == zlib.crc32(np.array(ids[p.start : p.start + p.length], "<u4").tobytes())
    for _, own in got.groupby("sequence_id"):
        own = own.sort_values("offset")
        assert own.offset.tolist() == [0, *own.length.cumsum().tolist()[:-1]] and own.length.sum() <= 2048
    assert got.doc_id.isna().sum() == 1
    least = max(-(-got.length.sum() // 2048), (got.length > 1024).sum())
    assert got.sequence_id.nunique() <= least * 1.02 + 1
    assert packing.best_fit(df.limit(0), PATH).count() == 0


def test_very_long_texts(spark):
    """Texts of millions of characters, white space among them, have the ids of the library."""
    texts = [" " * 1_000_000, "a\n" + "\n" * 1_000_000 + "b", "word " * 400_000, "x" * 3000 + "\t \n" * 40_000 + "end"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    t = Tokenizer.from_file(PATH)
    got = packing.pieces(df, PATH).toPandas()
    for i, text in enumerate(texts):
        ids = [*t.encode(text, add_special_tokens=False).ids, 0]
        own = got[got.doc_id == i].sort_values("piece")
        assert own.length.sum() == len(ids)
        for p in own.itertuples():
            assert p.ids_crc32 == zlib.crc32(np.array(ids[p.start : p.start + p.length], "<u4").tobytes())
