import itertools
import random
import re

import numpy as np
import pytest
import xxhash

from quotapath.llm import simhash
from quotapath.llm.components import connected_components


def brute_fingerprint(text, width=3):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    grams = [" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(fps):
    """fps: [(id, fingerprint)] -> {id: least reachable id}"""
    root = {i: i for i, _ in fps}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for (i, a), (j, b) in itertools.combinations(fps, 2):
        if (a ^ b).bit_count() <= 3:
            x, y = find(i), find(j)
            root[max(x, y)] = min(x, y)
    return {i: find(i) for i, _ in fps}


def unsigned(x):
    return x & 0xFFFFFFFFFFFFFFFF


def test_fingerprints_match_brute_force(docs):
    got = {r.doc_id: unsigned(r.fp) for r in simhash.fingerprints(docs).collect()}
    want = {r.doc_id: brute_fingerprint(r.text) for r in docs.collect()}
    assert got == want


def test_components_match_brute_force(docs):
    rows = simhash.near_duplicates(docs).collect()
    want = brute_components([(r.doc_id, unsigned(r.fp)) for r in rows])
    assert {r.doc_id: r.component_id for r in rows} == want
    assert len(set(want.values())) < len(want)


@pytest.mark.parametrize("direct", [4096, 24])
def test_dense_clusters(spark, monkeypatch, direct):
    """Chains, a star and a dense ball; with small buckets, the second level decides."""
    rng = random.Random(5)
    fps = {rng.getrandbits(64) for _ in range(100)}
    center = rng.getrandbits(64)
    fps |= {center ^ sum(1 << b for b in rng.sample(range(64), 2)) for _ in range(150)}
    fps |= {center ^ (x << 40) for x in range(64)}
    walk = rng.getrandbits(64)
    for _ in range(60):
        walk ^= sum(1 << b for b in rng.sample(range(64), 3))
        fps.add(walk)
    rows = list(enumerate(sorted(fps)))
    monkeypatch.setattr(simhash, "DIRECT", direct)
    df = spark.createDataFrame([(x - (1 << 64) if x >> 63 else x, i) for i, x in rows], "fp long, node long").repartition(3)
    links = simhash.link_table(df)
    comps = {r.node: r.component for r in connected_components(links).collect()}
    assert {i: comps.get(i, i) for i, _ in rows} == brute_components(rows)


def test_neighbour_lookup_equals_pairs():
    rng = np.random.default_rng(1)
    fp = np.unique(rng.integers(0, 1 << 12, 300).astype(np.uint64))
    u, v = simhash._by_neighbours(fp, np.arange(len(fp)))
    want = {(i, j) for i, j in itertools.combinations(range(len(fp)), 2) if int(fp[i] ^ fp[j]).bit_count() <= 3}
    assert set(zip(u.tolist(), v.tolist(), strict=True)) == want


def test_edges(edges, no_docs):
    got = simhash.near_duplicates(edges)
    assert got.columns == ["doc_id", "fp", "component_id"]
    rows = sorted(tuple(r) for r in got.collect())
    assert len(rows) == edges.count()
    assert [r[2] for r in rows if r[0] in (0, 1, 2)] == [0, 0, 0]
    assert [r[2] for r in rows if r[0] in (4, 5)] == [4, 4, 4]
    assert simhash.near_duplicates(no_docs).collect() == []
    kept = simhash.keep_one(edges)
    assert kept.columns == edges.columns
    assert sorted(r.doc_id for r in kept.collect()) == [0, 3, 4, 6, 7]


def test_components_of_a_long_path(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(500, 500)], "u long, v long")
    assert {tuple(r) for r in connected_components(e).collect()} == {(i, 0) for i in range(201)}
