import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from wedgeworks.llm import passages, substring_dedup, suffix_dedup


def made(seed, n=150):
    r = random.Random(seed)
    word = lambda: r.choice(["é", "aa", "b", "cde", "zz", "qü"]) + r.choice("abcdefgh")
    shared = [" ".join(word() for _ in range(r.choice([10, 25, 60]))) for _ in range(8)]
    rows = []
    for i in range(n):
        parts = [r.choice(shared) if r.random() < 0.5 else " ".join(word() for _ in range(r.randint(0, 40))) for _ in range(r.randint(0, 6))]
        rows.append((i * 7 % 1000, r.choice([" ", "\n", "  "]).join(parts)))
    rows += [(5000 + i, rows[i][1]) for i in range(10)] + [(9000, None), (9001, "ab " * 300), (9002, "ab " * 299), (9003, "x" * 450), (9004, "solo " * 3), (None, rows[3][1] + " end")]
    return rows


def slow_bytes(rows, length):
    raws = [(t or "").encode() for _, t in rows]
    seen = Counter(raw[i : i + length] for raw in raws for i in range(len(raw) - length + 1))
    for (doc_id, _), raw in zip(rows, raws):
        gone = [False] * len(raw)
        for i in range(len(raw) - length + 1):
            if seen[raw[i : i + length]] > 1:
                gone[i : i + length] = [True] * length
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
        yield doc_id, len(raw), sum(gone), spans, hashlib.sha256(kept).hexdigest()


def slow_words(rows, window):
    seen, found = set(), []
    for doc_id, text in sorted(rows, key=lambda x: (x[0] is None, x[0] or 0)):
        words = (text or "").encode().split()
        gone = [False] * len(words)
        for i in range(len(words) - window + 1):
            w = tuple(words[i : i + window])
            if w in seen:
                gone[i : i + window] = [True] * window
            seen.add(w)
        kept = b" ".join(w for w, g in zip(words, gone) if not g)
        found.append((doc_id, len(words), sum(gone), hashlib.sha256(kept).hexdigest()))
    return found


@pytest.mark.parametrize("hot", [None, 1])
def test_bytes_against_brute_force(spark, hot):
    for length, gram in ((200, 32), (40, 12)):
        rows = made(length)
        df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as tag", "2 as h")
        got = suffix_dedup.digests(df, length, gram, hot).collect()
        assert sorted(map(str, map(tuple, got))) == sorted(map(str, slow_bytes(rows, length)))


@pytest.mark.parametrize("hot", [None, 1])
def test_words_against_brute_force(spark, hot):
    for window, gram in ((20, 5), (6, 3)):
        rows = made(window)
        df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as tag", "2 as n")
        got = substring_dedup.digests(df, window, gram, hot).collect()
        assert sorted(map(str, map(tuple, got))) == sorted(map(str, slow_words(rows, window)))


def test_repeated_and_empty_rows(spark):
    text = " ".join(f"w{i}" for i in range(60))
    df = spark.createDataFrame([(1, text), (1, text), (2, "x"), (2, "y")], "doc_id long, text string")
    assert [r.n_removed for r in suffix_dedup.digests(df).orderBy("n_bytes").collect()] == [0, 0, len(text), len(text)]
    assert [r.n_removed for r in substring_dedup.digests(df).collect()] == [0] * 4
    for f in (suffix_dedup.digests, substring_dedup.digests, substring_dedup.dedup):
        assert f(df.limit(0)).count() == 0


def test_dedup_texts(spark):
    same = " ".join(f"w{i}" for i in range(30))
    rows = [(1, f"a\nb {same}\nc", "x"), (2, f"d  e {same}\n\nf g", "y"), (3, None, None), (4, same, "z")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = {r.doc_id: r for r in substring_dedup.dedup(df).collect()}
    assert got[1].text == rows[0][1] and got[2].text == "d  e f g" and got[3].text is None and got[4].text == ""
    assert got[2].source == "y" and got[2].n_removed == 30
    spans = {r.doc_id: r for r in suffix_dedup.dedup(df, 60, 16).collect()}
    assert bytes(spans[2].kept).startswith(b"d  e") and len(spans[2].removed_spans) == 1


def test_automaton():
    r = random.Random(0)
    for _ in range(200):
        a, texts = substring_dedup.SuffixAutomaton(), []
        for _ in range(4):
            words = [r.choice([b"a", b"b", b"c"]) for _ in range(r.randint(0, 12))]
            for j, size in enumerate(a.matches(words)):
                has = lambda n, j=j, words=words: any(words[j + 1 - n : j + 1] == t[i : i + n] for t in texts for i in range(len(t) - n + 1))
                assert size == max(n for n in range(j + 2) if n == 0 or has(n))
            a.add(words)
            texts.append(words)


@pytest.mark.parametrize("words", [True, False])
def test_anchors_beyond_the_range_of_places(monkeypatch, words):
    r = random.Random(8)
    kind = passages.Kind(words, 12, 4)
    passage = " ".join(r.choice("abcdefgh") * 2 for _ in range(40))
    texts = [" ".join(r.choice("ijklmnop") * 2 for _ in range(n)) + " " + passage for n in (3, 1000)]
    at = [len(t[: t.index(passage)].split()) if words else t.index(passage) for t in texts]
    size = len(passage.split()) if words else len(passage)
    monkeypatch.setattr(passages, "PLACE", np.uint64((1 << 8) - 1))
    found = []
    for text, begin in zip(texts, at):
        _, first, spans, anchors, _ = passages.pieces_of(passages.units([text.encode()], kind), kind)
        every = dict(zip(np.repeat(first - np.cumsum(np.r_[0, spans[:-1]]), spans) + np.arange(spans.sum()), np.repeat(anchors, spans)))
        found.append([every[begin + k] for k in range(size - kind.length + 1)])
    assert [len(set(f)) > 1 for f in found] == [True, True]
    assert found[0] == found[1]


def test_lengths_of_many_spans(spark):
    r = random.Random(12)
    shared = "".join(r.choice("abcdefgh ") for _ in range(1500))
    rows = [(1, shared), (2, "x" + shared + "y"), (3, shared[100:600])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for length in (287, 320, 700):
        got = suffix_dedup.digests(df, length).collect()
        assert sorted(map(str, map(tuple, got))) == sorted(map(str, slow_bytes(rows, length)))
    with pytest.raises(ValueError):
        passages.Kind(False, 70_000, 32)


def test_anchors_do_not_depend_on_where_a_span_is():
    """In texts beyond 16,777,216 units too, whose keys are looked at in stretches."""
    r = np.random.default_rng(4)
    hashes = r.integers(0, 1 << 63, 5_000, dtype=np.uint64)
    hashes[1000:1400] = hashes[3000:3400]
    slow = np.array([i + int(np.argmin(hashes[i : i + 40] >> np.uint64(24))) for i in range(len(hashes) - 39)])
    for most in (50, 97, 1000, 1 << 24):
        assert (passages.least_grams(hashes, 40, most) == slow).all()
    kind = passages.Kind(False, 200, 32)
    span = bytes(r.integers(97, 122, 400, dtype=np.uint8))
    far = bytes(r.integers(97, 122, (1 << 24) + 5_000, dtype=np.uint8)) + span
    alone = {(int(h), int(c)) for _, _, _, h, c in zip(*passages.pieces_of(passages.units([span], kind), kind))}
    text, first, spans, h, c = passages.pieces_of(passages.units([far], kind), kind)
    late = {(int(x), int(y)) for x, y, f in zip(h, c, first) if f >= len(far) - 400}
    assert len(late & alone) >= len(alone) - 1
