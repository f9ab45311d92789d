import random

import numpy as np
import pytest

from quotapath.llm import decontaminate as d

from .conftest import rows


def distance(item, text):
    """Fewest edits of the item against any stretch of the text."""
    row = [0] * (len(text) + 1)
    for i, c in enumerate(item, 1):
        last, row = row, [i]
        for j, x in enumerate(text, 1):
            row.append(min(last[j - 1] + (c != x), last[j] + 1, row[j - 1] + 1))
    return min(row)


def edit(text, n, rng):
    t = list(text)
    for _ in range(n):
        k = rng.randrange(len(t))
        t[k : k + 1] = rng.choice([[], ["x"], [t[k], "q"]])
    return "".join(t)


@pytest.fixture(scope="module")
def case():
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randrange(2, 8)))
    text = lambda n: " ".join(word() for _ in range(n))
    items = [(i, text(n)) for i, n in enumerate([2, 3, 5, 8, 12, 20, 30, 45])] + [(90, "tiny"), (91, None), (92, ""), (93, "eightchr")]
    docs = [(0, None), (1, ""), (2, text(60))]
    for k, (i, t) in enumerate(x for x in items if x[1]):
        for j, share in enumerate((0, 0.04, 0.09, 0.13, 0.3)):
            docs.append((100 * k + j + 10, f"{text(10)} {edit(t, int(len(t) * share), rng)}  {text(12)}"))
        docs.append((100 * k + 50, t))
        docs.append((100 * k + 51, t.upper().replace(" ", " \n\t ")))
        docs.append((100 * k + 52, t[: len(t) * 3 // 4]))
    return docs, items


def brute(docs, items):
    out = []
    for i, t in docs:
        for j, x in items:
            x, n = d.normal(x), d.normal(t)
            if not x:
                continue
            budget = min(int(len(x) * d.BUDGET), max(0, (len(x) - d.Q) // d.Q))
            if (e := distance(x, n)) <= budget:
                out.append((i, j, e))
    return sorted(out)


@pytest.mark.parametrize("block_bytes", [1 << 20, 100])
def test_matches_brute_force(spark, case, block_bytes):
    docs, items = case
    got = d.leaks(spark.createDataFrame(docs, "doc_id long, text string").repartition(3), spark.createDataFrame(items, "item_id long, text string"), block_bytes=block_bytes)
    want = brute(docs, items)
    assert rows(got, "doc_id", "item_id", "edits") == sorted(want, key=repr)
    assert len([w for w in want if w[2]]) > 10


def test_exact_passages_of_the_tables(spark):
    docs, items = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "benchmark"))
    texts, passages = docs.collect(), items.collect()
    want = {(r.doc_id, b.item_id) for r in texts for b in passages if b.text in r.text}
    got = {(r.doc_id, r.item_id) for r in d.leaks(docs, items).collect()}
    assert want <= got and len(got) < 1.2 * len(want)
    kept = d.drop_leaks(docs, items)
    assert kept.columns == docs.columns
    assert {r.doc_id for r in texts} - {r.doc_id for r in kept.collect()} == {i for i, _ in got}


def test_edges(spark, edges, no_docs):
    items = spark.createDataFrame([(1, "The same text, again"), (2, "x" * 40), (3, None), (None, "one")], "item_id long, text string")
    got = rows(d.leaks(edges, items), "doc_id", "item_id")
    assert got == sorted([(3, None), (4, 1), (5, 1), (5, 1), (6, 2)], key=repr)
    assert d.leaks(no_docs, items).collect() == []
    none = items.limit(0)
    assert d.leaks(edges, none).collect() == [] and d.drop_leaks(edges, none).count() == edges.count()


def test_banded_distance():
    rng = random.Random(1)
    for _ in range(200):
        item = bytes(rng.choice(b"abc") for _ in range(rng.randrange(1, 12)))
        width = rng.randrange(1, 6)
        region = bytes(rng.choice(b"abc") for _ in range(len(item) + width - 1))
        got = d.banded_distance(np.frombuffer(item, np.uint8), np.frombuffer(region, np.uint8), width)
        assert got >= distance(item, region)
        if width > 2 * len(item):
            assert got == distance(item, region)


def test_texts_of_one_id_count_once(spark):
    """The nearest one, and of these the shortest, whatever the size of the blocks."""
    text = "The quick brown fox jumps over the lazy dog while seven wizards boxed quickly by the pond"
    items = [(9, text + " at noon"), (9, text), (9, text.replace("lazy", "l4zy")), (8, "tiny"), (8, "tin"), (7, text.replace("quick", "quack"))] + [(i, f"other words of item {i} " * 3) for i in range(100, 130)]
    docs = spark.createDataFrame([(1, f"so {text} at noon, a tiny one"), (1, text)], "doc_id long, text string")
    benchmark = spark.createDataFrame(items, "item_id long, text string")
    got = [rows(d.leaks(docs, benchmark, block_bytes=n)) for n in (1 << 20, 200, 50)]
    assert got[0] == got[1] == got[2]
    assert [r for r in got[0] if r[1] == 9] == [(1, 9, 0, len(text))] * 2 and [r for r in got[0] if r[1] == 8] == [(1, 8, 0, 3)]
