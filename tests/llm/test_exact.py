import hashlib
import random
import re

from wedgeworks.llm import exact_dedup


def slow(rows):
    """Groups by plain text; the row that stays has the most code points, then the smallest doc_id."""
    groups = {}
    for doc_id, text in rows:
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", text or ""), []).append((doc_id, text or ""))
    for plain, own in groups.items():
        keep = min(own, key=lambda x: (-len(x[1]), x[0] is None, x[0] or 0))[0]
        for doc_id, _ in own:
            yield doc_id, keep, len(own), hashlib.sha256(plain.encode()).hexdigest()


def test_against_brute_force(spark):
    r = random.Random(8)
    texts = ["", " \n", "a b", "ab", "a\tb ", "\x0bab\x0c", "\xa0ab", "ü x", "üx", "long " * 100_000, "long" * 100_000, None]
    rows = [(i, r.choice(texts)) for i in range(300)] + [(7, "a b"), (7, "a b"), (None, "ab"), (None, None), (3, "own")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as uid", "2 as run", "'x' as sha", "3 as size", "4 as best")
    got = exact_dedup.exact_dedup(df).collect()
    assert sorted(map(str, ((x.doc_id, x.keep_id, x.group_size, x.text_sha256) for x in got))) == sorted(map(str, slow(rows)))
    kept = [x for x in got if x.kept]
    assert len(kept) == len({x.text_sha256 for x in got}) and all(x.doc_id == x.keep_id for x in kept)
    assert exact_dedup.exact_dedup(df.limit(0)).count() == 0


def test_rounds_keep_the_same_rows(spark):
    rows = [(i, "same" if i % 3 else f"own {i % 50}") for i in range(2_000)]
    entries = exact_dedup.digests(spark.createDataFrame(rows, "doc_id long, text string")).cache()
    ways = []
    for rounds in (1, 2, 3):
        leaves = exact_dedup.leaf_runs(exact_dedup.dealt(entries, rounds), rounds)
        ways.append(exact_dedup.merge_runs(leaves, rounds).select("sha", "size", "best.doc_id").collect())
    assert sorted(map(str, ways[0])) == sorted(map(str, ways[1])) == sorted(map(str, ways[2])) and len(ways[0]) == 51
    assert sum(x["size"] for x in ways[2]) == 2_000


def test_rounds_exchange_between_partners(spark):
    """One shuffle a round and no other; an entry's run differs from the one before in one digit at most."""
    docs = spark.range(500).selectExpr("id as doc_id", "concat('t', id % 90) as text")
    leaves = exact_dedup.leaf_runs(exact_dedup.dealt(exact_dedup.digests(docs), 2), 2)
    plan = exact_dedup.merge_runs(leaves, 2)._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[-1]
    assert plan.count("Exchange") == 3 and "HashAggregate" not in plan
    assert [exact_dedup.rounds_for(n) for n in (0, 8_000_000, 8_000_001, 20_000_000_000)] == [1, 1, 2, 5]
