import datetime
import gzip
import hashlib
import random

import duckdb
import pytest

from quotapath.llm import warc

from .conftest import rows


@pytest.mark.parametrize("k", [0, 1, 2, 3, 5, 8, 13])
def test_loser_tree(k):
    rng = random.Random(k)
    runs = [sorted((rng.randrange(20), i) for i in range(rng.randrange(0, 30))) for _ in range(k)]
    assert list(warc.LoserTree(runs)) == sorted(x for r in runs for x in r)


@pytest.mark.parametrize(
    ("url", "key"),
    [
        ("http://www.Example.com/A/b?x=1#f", "com,example,www)/a/b?x=1"),
        ("https://example.com:443", "com,example)/"),
        ("http://example.com:8080/", "com,example:8080)/"),
        (None, ")/"),
        ("", ")/"),
        ("http://[bad", "http://[bad"),
    ],
)
def test_url_key(url, key):
    assert warc.url_key(url) == key


def test_record():
    when = datetime.datetime(2021, 2, 3, 4, 5, 6)
    body = "né <p>\r\n\r\n</p>".encode()
    member = warc.page_record(7, "http://e.example/ä\r\nX: y", when, body, None)
    headers, block = warc.parse_record(member)
    assert gzip.decompress(member).startswith(b"WARC/1.1\r\nWARC-Type: response\r\n")
    assert headers["warc-target-uri"] == "http://e.example/%C3%A4%0D%0AX:%20y" and headers["warc-date"] == "2021-02-03T04:05:06Z"
    assert block.endswith(body)
    assert warc.page_facts(member) == (7, len(body), hashlib.sha1(body).hexdigest(), "response", None)
    assert warc.page_facts(warc.page_record(8, None, when, body, 7)) == (8, len(body), hashlib.sha1(body).hexdigest(), "revisit", 7)
    for spoilt in (member[:-9], member[:40] + b"\0" + member[41:], gzip.compress(b"hello")):
        with pytest.raises(ValueError):
            warc.page_facts(spoilt)


@pytest.fixture(scope="module")
def pages(spark):
    big, other = "<p>same</p>" * 200, "ü" * 500
    data = [(i, f"http://h{i % 3}.example/{i % 5}", big if i % 2 else f"page {i}") for i in range(40)]
    data += [(50, "http://one.example/", "x" * 999), (51, "http://one.example/", "x" * 999), (52, None, other), (53, "", other), (54, "http://n.example", None), (55, "http://n.example", ""), (None, "http://n.example", big), (39, "http://h0.example/4", big)]
    return spark.createDataFrame(data, "page_id long, url string, html string").repartition(5)


def brute(pages):
    data = [(r.page_id, (r.html or "").encode()) for r in pages.collect()]
    best = {}
    for i, p in data:
        if i is not None and len(p) >= 1000:
            best[p] = max(i, best.get(p, i))
    out = []
    for i, p in data:
        to = best.get(p) if best.get(p) != i else None
        out.append((i, len(p), hashlib.sha1(p).hexdigest(), "response" if to is None else "revisit", to))
    return sorted(out, key=repr)


@pytest.mark.parametrize("options", [{}, {"archive_bytes": 2000}, {"max_broadcast": 0}])
def test_round_trip(pages, options):
    got = warc.round_trip(pages, **options)
    assert rows(got, "page_id", "payload_bytes", "payload_digest", "record_type", "refers_to") == brute(pages)


def test_index_is_globally_ordered(pages):
    captures = warc.write_archives(pages, archive_bytes=1500)
    assert captures.select("archive").distinct().count() > 5
    for r in captures.groupBy("run").agg({"key": "count"}).collect():
        own = [(x.key, x.time) for x in captures.where(captures.run == r.run).collect()]
        assert own == sorted(own)
    index = warc.merge_runs(captures)
    got = [(r.key, r.time, -1 if r.page_id is None else r.page_id) for r in index.collect()]
    assert got == sorted(got) and len(got) == pages.count()


def test_query_equals_its_sql(spark):
    from quotapath.llm.queries import ORACLE_SQL, op4_warc

    con = duckdb.connect()
    con.sql("CREATE VIEW pages AS SELECT * FROM '/root/testdata/sf0.01/pages.parquet'")
    want = sorted(con.sql(ORACLE_SQL["op4_warc"]).fetchall(), key=repr)
    got = op4_warc(spark, "/root/testdata/sf0.01")
    assert sorted((tuple(r) for r in got.collect()), key=repr) == want


def test_empty(pages):
    assert warc.round_trip(pages.limit(0)).collect() == []
