import hashlib
import random

import numpy as np

from wedgeworks.llm import sketch


def shingles(text):
    import re

    w = re.findall(r"[^\x20\x09-\x0D]+", text)
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_estimates():
    r = random.Random(1)
    a = [r.choice("abcdefgh") * 2 + str(r.randint(0, 9)) for _ in range(3000)]
    b = a[:2000] + [x + "!" for x in a[2000:]]
    x, y = " ".join(a), "\n".join(b)
    sx, sy = shingles(x), shingles(y)
    p, q = sketch.sketch(x.encode()), sketch.sketch(y.encode())
    assert abs(sketch.resemblance(p, q) - len(sx & sy) / len(sx | sy)) < 0.12
    assert abs(sketch.containment(p, q) - len(sx & sy) / len(sx)) < 0.15
    assert abs(sketch.distinct(p) / len(sx) - 1) < 0.3
    assert (sketch.merge(p, q) == sketch.smallest(np.union1d(p, q), 128)).all()
    few, more = sketch.sketch(b"a b c d e f g"), sketch.sketch(b"a b c d e f x")
    assert sketch.resemblance(few, more) == 2 / 4 and sketch.distinct(few) == 3
    assert sketch.resemblance(sketch.sketch(b""), sketch.sketch(b" ")) == 1
    assert (sketch.from_text(sketch.to_text(p)) == p).all()
    big = np.repeat(np.arange(2000, dtype=np.uint64), 50)
    assert (sketch.smallest(big, 128) == np.arange(128)).all()


def test_report_against_brute_force(spark):
    r = random.Random(2)
    rows = [(i * 3, " ".join(r.choice(["é", "bb", "c😀", "d"]) for _ in range(r.choice([0, 2, 30, 400]))), 1) for i in range(120)]
    rows += [(9, None, 1), (9, "zz", 1), (None, "last", 1), (360, "q " * 30000, 2)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_chars int")
    got = {(x.doc_id, x.edited_sha256): x for x in sketch.edited_report(df).collect()}
    order = sorted([(d is not None, d or 0, t or "") for d, t, _ in rows], reverse=True)
    assert len(got) == len(rows)
    for i, (has, d, t) in enumerate(order):
        nxt = order[(i + 1) % len(order)][2]
        n = len(t)
        edited = t[: n - n // 2] + nxt[: n // 2]
        x = got[(d if has else None, hashlib.sha256(edited.encode()).hexdigest())]
        mine = sketch.sketch(t.encode())
        assert x.n_chars == n and x.fingerprint == sketch.to_text(mine)
        assert x.near_next == sketch.resemblance(mine, sketch.sketch(nxt.encode()))
        assert x.near_edited == sketch.resemblance(mine, sketch.sketch(edited.encode()))
    assert sketch.edited_report(df.limit(0)).count() == 0
    one = sketch.edited_report(df.limit(1)).collect()
    assert len(one) == 1 and one[0].near_next == 1
    assert sketch.fingerprints(df).count() == len(rows)
