import hashlib
import random
import re

import duckdb
import numpy as np
import pytest

from quotapath.llm import substring
from quotapath.llm.fmindex import Bits, FMIndex

from .conftest import rows


def brute(docs, width):
    words = [(i, re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t in docs]
    least = {}
    for i, ws in words:
        for k in range(len(ws) - width + 1):
            key = tuple(ws[k : k + width])
            if i is not None:
                least[key] = min(i, least.get(key, i))
    out = []
    for i, ws in words:
        gone = set()
        for k in range(len(ws) - width + 1):
            if i is not None and least[tuple(ws[k : k + width])] < i:
                gone.update(range(k, k + width))
        out.append((i, " ".join(w for k, w in enumerate(ws) if k not in gone), len(ws), len(gone)))
    return sorted(out, key=repr)


def test_rank():
    rng = np.random.default_rng(0)
    for n in (0, 1, 63, 64, 65, 500):
        x = rng.random(n) < 0.4
        b = Bits(x)
        at = np.arange(n + 1)
        assert b.rank(at).tolist() == [0, *np.cumsum(x).tolist()]


@pytest.mark.parametrize("width", [1, 3, 4, 7])
def test_matching_statistics(width):
    rng = np.random.default_rng(width)
    texts = [rng.integers(0, 4, n).astype(np.uint64) for n in (30, 1, 17, 40, 8)]
    values = np.array([5, 3, 9, 1, 7])
    index = FMIndex(texts, values, width)
    queries = [*texts, rng.integers(0, 5, 60).astype(np.uint64), np.zeros(0, np.uint64), np.full(9, 99, np.uint64)]
    for q, (length, least) in zip(queries, index.matching_statistics(queries), strict=True):
        for i in range(len(q)):
            want, who = 0, -1
            for t, v in zip(texts, values.tolist(), strict=True):
                for j in range(len(t)):
                    k = 0
                    while k < width and i + k < len(q) and j + k < len(t) and q[i + k] == t[j + k]:
                        k += 1
                    want = max(want, k)
                    if k == width:
                        who = v if who < 0 else min(who, v)
            assert (length[i], least[i]) == (want, who)


@pytest.fixture(scope="module")
def made(spark):
    """A passage in many documents at all places, near copies, copies, repeats within a document."""
    rng = random.Random(4)
    vocab = [f"w{i}" for i in range(40)] + ["é", "Ü,", "x." * 30]
    text = lambda n: [rng.choice(vocab) for _ in range(n)]
    passage, long = text(22), text(90)
    docs = []
    for i in range(60):
        t = text(rng.randrange(0, 50))
        if i % 2:
            k = rng.randrange(len(t) + 1)
            t[k:k] = passage
        if i % 7 == 0:
            t += long[: rng.randrange(5, 90)] + text(3)
        if i % 11 == 0:
            t += t
        docs.append((i, "  ".join(t) if i % 3 else "\n".join(t)))
    docs += [(100, docs[13][1]), (101, docs[13][1]), (101, docs[13][1]), (-5, docs[7][1]), (None, docs[7][1]), (102, None), (103, ""), (102, " ".join(long))]
    return docs, spark.createDataFrame(docs, "doc_id long, text string").repartition(4)


@pytest.mark.parametrize("options", [{}, {"crowd": 1}, {"crowd": 5, "shard_words": 10}, {"max_broadcast": 0}])
def test_matches_brute_force(made, options):
    docs, df = made
    for width, anchor in ((12, 5), (8, 8)):
        got = rows(substring.remove_repeats(df, width, anchor=anchor, **options), "doc_id", "text", "n_words", "n_removed")
        assert got == brute(docs, width)


def test_tables(docs):
    got = rows(substring.remove_repeats(docs), "doc_id", "text", "n_words", "n_removed")
    assert got == brute([(r.doc_id, r.text) for r in docs.collect()], 50)
    assert sum(r[3] for r in got) > 500


def test_query_equals_its_sql(spark):
    from quotapath.llm.queries import ORACLE_SQL, op5_substring

    con = duckdb.connect()
    con.sql("CREATE VIEW documents AS SELECT * FROM '/root/testdata/sf0.001/documents.parquet'")
    want = sorted(con.sql(ORACLE_SQL["op5_substring"]).fetchall())
    assert sorted(tuple(r) for r in op5_substring(spark, "/root/testdata/sf0.001").collect()) == want


def test_edges(edges, no_docs):
    got = {r.doc_id: r for r in substring.remove_repeats(edges, 3, anchor=2, digest=True).collect()}
    assert got[5].n_removed == got[5].n_words == 8 and got[4].n_removed == 0
    assert got[5].kept_sha256 == got[0].kept_sha256 == hashlib.sha256(b"").hexdigest()
    assert substring.remove_repeats(edges).count() == edges.count()
    assert substring.remove_repeats(no_docs).collect() == []
