import gzip
import random

import pyarrow as pa

from wedgeworks.llm import warc


def test_ranges_own_each_record_once():
    r = random.Random(1)
    payloads = [bytes(r.getrandbits(8) for _ in range(r.choice([0, 10, 3000]))) for _ in range(40)]
    payloads += [warc.MAGIC * 50, gzip.compress(b"WARC/1.1\r\nnested"), b"\r\n\r\nWARC/1.1\r\n"]
    raw = b"".join(warc.record(i, 0, f"http://x/{i}\r\n%", p, None) for i, p in enumerate(payloads))
    for split in (1, 7, 100, 5000, 1 << 20):
        got = []
        for begin in range(0, len(raw), split):
            source = warc.Source(pa.BufferReader(raw), len(raw))
            got += [x for _, x in warc.records_in(source, begin, min(begin + split, len(raw)))]
        assert [warc.parsed(x)[1] for x in got] == payloads
        if split > 100:
            continue
        assert gzip.decompress(raw).count(b"WARC-Type") >= len(payloads)


def test_stored_gzip_members_inside_payloads():
    inner = warc.record(99, 0, "u", b"inside", None)
    import zlib

    outer = zlib.compressobj(0, zlib.DEFLATED, 31)  # stored: the inner member stands in the file as it is
    body = warc.VERSION + f"WARC-Type: response\r\nContent-Length: {len(inner)}\r\n\r\n".encode() + inner + warc.END
    raw = outer.compress(body) + outer.flush()
    source = warc.Source(pa.BufferReader(raw), len(raw))
    assert len(list(warc.records_in(source, 0, len(raw)))) == 1


def test_odd_rows(spark):
    big = "ü<p>" * 200000
    rows = [(1, "u", None), (2, "u\n", ""), (3, "v", "a"), (4, None, "a"), (5, "w", big), (6, "x", big), (7, "y", "z"), (7, "y", "z"), (None, "n", "q")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as copy", "2 as payload")
    got = sorted((x.page_id or 0, x.payload_bytes, x.record_type, x.refers_to) for x in warc.round_trip(df).collect())
    n = len(big.encode())
    assert got[:7] == [(0, 1, "response", None), (1, 0, "revisit", 2), (2, 0, "response", None), (3, 1, "revisit", 4), (4, 1, "response", None), (5, n, "revisit", 6), (6, n, "response", None)]
    assert len(got) == 9 and {x[:3] for x in got[7:]} == {(7, 1, "response")}
    assert warc.round_trip(df.limit(0)).count() == 0
    least = {x.page_id: x.record_type for x in warc.round_trip(df, least=2).collect()}
    assert least[3] == "response" and least[5] == "revisit"


def test_ranges_fetch_little_more_than_they_own():
    r = random.Random(7)
    raw = b"".join(warc.record(i, 0, "u", bytes(r.getrandbits(8) for _ in range(r.choice([100, 2000, 90_000]))), None) for i in range(700))
    split, found, fetched = 4 << 20, 0, 0
    for begin in range(0, len(raw), split):
        source = warc.Source(pa.BufferReader(raw), len(raw))
        found += sum(1 for _ in warc.records_in(source, begin, min(begin + split, len(raw))))
        fetched += source.fetched
    ranges = -(-len(raw) // split)
    assert found == 700 and len(raw) > 15 << 20 and fetched <= 1.1 * len(raw) + ranges * warc.BLOCK
