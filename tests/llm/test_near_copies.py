import itertools
import random

import numpy as np
import pytest

from tests.llm.test_simhash import roots
from wedgeworks.llm import near_copies, stages


def slow_shingles(text):
    words = (text or "").lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def resemblance(x, y):
    return len(x & y) / len(x | y) if x | y else 1.0


def edited(r, words, share):
    """Words changed at places that leave about so large a similarity of the shingles."""
    out, changed = list(words), 0
    lost = (1 - share) / (1 + share) * (len(words) - 4)
    for at in range(2, len(words) - 4, 9):
        if changed + 5 > lost:
            break
        out[at], changed = f"new{r.randrange(10**6)}", changed + 5
    return out


def test_stage_finds_all_pairs_of_similarity_08(spark):
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(5))
    common = [word() for _ in range(30)]
    texts = []
    for k in range(60):
        base = [word() for _ in range(r.choice([90, 150, 400]))]
        base[20:20] = common if k % 2 else []
        texts += [" ".join(base), " ".join(edited(r, base, [0.81, 0.85, 0.9, 0.95][k % 4]))]
    texts += ["a b c", "A b  c", "a b d", "", None, " \n", "one", " ".join(common)]
    rows = [(i if i != 3 else None, t, "en", "s", 0) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    own = [slow_shingles(t) for t in texts]
    pairs = [(a, b) for a, b in itertools.combinations(range(len(texts)), 2) if resemblance(own[a], own[b]) >= 0.8]
    assert sum(resemblance(own[a], own[b]) < 0.9 for a, b in pairs) >= 10
    root = roots(range(len(texts)), pairs)
    first = {}
    for i in root:
        first.setdefault(root[i], []).append((rows[i][0] is None, rows[i][0] or 0))
    want = sorted(min(v) for v in first.values())
    got = sorted((x.doc_id is None, x.doc_id or 0) for x in stages.no_near_copies(docs).collect())
    assert got == want


@pytest.mark.parametrize("size", [70, 200])
def test_meetings_of_large_buckets(spark, size):
    rows = [(7, i, i if i % 5 else 0, 10 << 32) for i in range(size)] + [(8, 1000, 1, 10 << 32), (8, 1001, 2, 20 << 32)]
    got = {(x.a, x.b) for x in near_copies.meetings(spark.createDataFrame(rows, "h long, uid long, label long, size long").selectExpr("*", "-1L as fp")).collect()}
    assert got == {(a, b) for a, b in itertools.combinations(range(size), 2) if a % 5 or b % 5}


def test_need_is_the_least_overlap():
    for n, m in itertools.product(range(1, 40), repeat=2):
        least = next(o for o in range(n + m + 1) if 5 * o >= 4 * (n + m - o))
        assert near_copies.need(n, m) == least


def test_bitmaps_rule_out_no_similar_pair():
    r = np.random.default_rng(5)
    ruled_out = 0
    for n in (0, 1, 5, 60, 500, 3000):
        for share in (1.0, 0.95, 0.9, 0.88, 0.5, 0.0):
            x = np.unique(r.integers(0, 1 << 63, n, dtype=np.uint64))
            y = np.unique(np.r_[x[: int(len(x) * share)], r.integers(0, 1 << 63, int(n * (1 - share)), dtype=np.uint64)])
            both = len(np.intersect1d(x, y))
            may = near_copies.may_be_similar(len(x), near_copies.bitmap(x), len(y), near_copies.bitmap(y))
            assert may or both * 5 < (len(x) + len(y) - both) * 4
            ruled_out += not may
    assert ruled_out >= 8
