import duckdb
import pytest

from quotapath.llm import bloom, lines
from quotapath.llm.queries import ORACLE_SQL

from .conftest import rows

WHITE = " \t\n\x0b\x0c\r"


def brute(docs, min_docs, keep_first=False):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    key = lambda x: x.strip(WHITE).translate(lower)
    count, first = {}, {}
    for i, t in docs:
        for k in {key(x) for x in (t or "").split("\n")} - {""}:
            count[k] = count.get(k, 0) + 1
            first[k] = min(i, first.get(k, i))
    out = []
    for i, t in docs:
        kept, seen = [], set()
        for x in (t or "").split("\n"):
            k = key(x)
            if count.get(k, 0) < min_docs or (keep_first and first[k] == i and k not in seen):
                kept.append(x)
            seen.add(k)
        out.append((i, None if t is None else "\n".join(kept)))
    return sorted(out, key=repr)


@pytest.mark.parametrize("keep_first", [False, True])
@pytest.mark.parametrize("max_broadcast", [1_000_000, 0])
@pytest.mark.parametrize("bits", [1 << 16, 1 << 20])
def test_matches_brute_force(docs, keep_first, max_broadcast, bits):
    """Also with a filter that is far too small, and without a broadcast of the keys."""
    got = lines.drop_common_lines(docs, 3, keep_first, bits=bits, max_broadcast=max_broadcast)
    assert got.columns == [*docs.columns, "n_lines", "n_dropped"]
    assert rows(got, "doc_id", "text") == brute([(r.doc_id, r.text) for r in docs.collect()], 3, keep_first)


def test_query_equals_its_sql(spark):
    from quotapath.llm.queries import op6_lines

    con = duckdb.connect()
    con.sql("CREATE VIEW documents AS SELECT * FROM '/root/testdata/sf0.01/documents.parquet'")
    want = sorted(con.sql(ORACLE_SQL["op6_lines"]).fetchall())
    got = sorted(tuple(r) for r in op6_lines(spark, "/root/testdata/sf0.01").collect())
    assert got == want and sum(r[2] for r in got) > 100


def test_edges(edges, no_docs, spark):
    got = lines.drop_common_lines(edges, 2, max_broadcast=0)
    assert rows(got, "doc_id", "text", "n_lines", "n_dropped") == rows(lines.drop_common_lines(edges, 2), "doc_id", "text", "n_lines", "n_dropped")
    by = {r.doc_id: r for r in got.collect()}
    assert by[0].text is None and by[0].n_lines == 1 and by[1].n_lines == 1 and by[1].n_dropped == 0
    assert by[5].n_dropped == 2 and by[5].text == ""
    assert lines.drop_common_lines(no_docs, 2).collect() == []
    with pytest.raises(ValueError):
        lines.drop_common_lines(edges, 1)


def test_filters_never_miss():
    import numpy as np

    rng = np.random.default_rng(0)
    a, b = rng.integers(0, 1 << 63, (2, 3000)).astype(np.uint64)
    b[:500] = a[:500]
    a[-10:] = a[:10]
    parts = []
    for h in (a, b):
        s = bloom.SeenTwice(1 << 18)
        s.add(h)
        parts.append(s)
    twice = parts[0].twice | parts[1].twice | (parts[0].once & parts[1].once)
    packed = np.packbits(twice)
    assert bloom.hit(packed, np.concatenate((a[:500], a[-10:])), 1 << 18).all()
    assert bloom.hit(packed, b[500:], 1 << 18).mean() < 0.1
