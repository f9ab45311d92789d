import zlib

import numpy as np
import pyarrow as pa
import pytest

from quotapath.llm import toxicity

WORDS = ["grey", "river", "stone", "market", "window", "garden", "letter", "morning", "travel", "bridge", "paper", "silver"]
BAD = ["vilewretch", "vilewretches", "foulmouth"]


@pytest.fixture(scope="module")
def corpus(spark):
    rng = np.random.default_rng(2)
    docs, labels = [], []
    for i in range(900):
        words = list(rng.choice(WORDS, int(rng.integers(15, 120))))
        toxic = i % 5 == 0
        if toxic:
            for _ in range(max(1, len(words) // 20)):
                words.insert(int(rng.integers(len(words))), str(rng.choice(BAD)))
        docs.append((i, " ".join(words)))
        if i % 3:
            labels.append((i, int(toxic)))
    return spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int"), {i for i in range(900) if i % 5 == 0}


def test_held_out_accuracy(corpus):
    docs, labels, toxic = corpus
    rows = toxicity.toxicity(docs, labels).collect()
    assert len(rows) == 900
    for r in rows:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1)
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7)
    held = [r for r in rows if r.held_out]
    wrong = [r.doc_id for r in held if r.predicted != (r.doc_id in toxic)]
    assert len(wrong) <= 0.02 * len(held)


def test_labels_of_the_held_out_fold_are_not_learned(corpus, spark):
    docs, labels, _ = corpus
    from quotapath.llm.langid import fold

    flipped = labels.selectExpr("doc_id", "CASE WHEN crc32(cast(cast(doc_id AS string) AS binary)) % 3 = 1 THEN 1 - toxic ELSE toxic END AS toxic")
    assert labels.where(fold(3) == 1).count() > 0
    a, b = (sorted(tuple(r) for r in toxicity.toxicity(docs, x).collect()) for x in (labels, flipped))
    assert a == b


def test_drop_and_edges(corpus, edges, no_docs, spark):
    docs, labels, toxic = corpus
    kept = {r.doc_id for r in toxicity.drop_toxic(docs, labels).collect()}
    assert len(kept & toxic) <= 6 and len(kept) > 700
    got = toxicity.toxicity(edges, labels).collect()
    assert len(got) == edges.count() and all(r.predicted == 0 for r in got)
    one_class = labels.where("toxic = 0")
    assert {r.score for r in toxicity.toxicity(edges, one_class).collect()} == {0.0}
    assert toxicity.toxicity(no_docs, labels).collect() == []
    nulls = spark.createDataFrame([(None, 1), (3, None)], "doc_id long, toxic int")
    assert toxicity.drop_toxic(edges, nulls).count() == edges.count()
    assert toxicity.drop_toxic(edges, nulls).columns == edges.columns


def test_tokens_follow_words():
    t = toxicity.Tokens(pa.array(["One two-three", None, "", "éa one"]))
    assert t.first.tolist() == [0, 3, 3, 3, 5]
    assert t.word[0] == t.word[4] and t.before[0] == t.before[3] and t.before[4] == t.word[3]


def test_smoothing_keeps_mass():
    n = np.array([[3.0, 0.0], [1.0, 5.0], [0.0, 2.0]])
    p = toxicity._smoothed(n, n.sum(axis=0), np.full((3, 1), 1 / 3))
    assert np.allclose(p.sum(axis=0), 1) and (p > 0).all()


def test_shared_counts_are_exact(spark):
    """Units that differ are never counted together, however many there are."""
    words = [f"w{i}x" for i in range(3000)]
    df = spark.createDataFrame([(" ".join(words),), ("w1x w1x w2x longestword",), (None,), ("",)], "text string")
    t = toxicity.Tokens(pa.array(["w1x w2x w3x absent"]))
    stem = toxicity.Tokens(pa.array(["longestword"])).stems(np.array([0]), 6)
    got = toxicity._shared(df.repartition(2), np.concatenate((t.word, stem)))
    assert (got * 3004).round(6).tolist() == [4, 3, 2, 1, 2]
    many = toxicity.Tokens(pa.array([" ".join(f"v{i}v" for i in range(300_000))])).word
    assert (toxicity._shared(df, many) * 3004).round(6).max() == 1


def _plainly(texts, labels, every):
    """The model's features by dictionaries and loops: (expressions, function of a text)."""
    import re
    from collections import Counter, defaultdict
    from math import log, sqrt

    split = lambda t: re.findall(rb"[0-9a-z\x80-\xff]+", (t or "").lower().encode())
    stems = lambda w: [w, *(w[:k] + b"*%d" % k for k in toxicity.STEMS if len(w) > k)]
    contexts = [defaultdict(set), defaultdict(set)]
    for t, y in zip(texts, labels, strict=True):
        for v, w, z in zip([None, None, *split(t)], [None, *split(t)], split(t), strict=False):
            for x in stems(z):
                contexts[y][x].add((v, w, z))
    n = [1 + sum(len(s) for x, s in c.items() if b"*" not in x) for c in contexts]
    told = set()
    for x in contexts[0].keys() | contexts[1].keys():
        a, b = (len(c.get(x, ())) for c in contexts)
        error = sqrt((a + b) / sum(n) * (1 / n[0] + 1 / n[1]))
        ratio = (b + 0.5) / n[1] / ((a + 0.5) / n[0])
        if a + b >= toxicity.CUTOFF and abs(b / n[1] - a / n[0]) >= toxicity.DEVIATION * error and max(ratio, 1 / ratio) >= toxicity.FACTOR:
            told.add(x)
    code = lambda w: next((x for x in stems(w) if x in told), "plain")
    pairs = [Counter(), Counter()]
    for t, y in zip(texts, labels, strict=True):
        u = [code(w) for w in split(t)]
        pairs[y].update(zip(["begin", *u], u, strict=False))
    shared = Counter(code(w) for t in every for w in split(t))
    words = sum(shared.values())
    share = {x: (shared[x] + 1) / words for x in told}
    share["plain"] = max(1 - sum(share.values()), 1e-9)
    share = {x: p / sum(share.values()) for x, p in share.items()}
    d = toxicity.DISCOUNT

    def p(y, v, u):
        kinds = Counter(b for _, b in pairs[y])
        low = lambda x: max(kinds[x] - d, 0) / sum(kinds.values()) + d * len(kinds) / sum(kinds.values()) * share[x]
        own = {b: c for (a, b), c in pairs[y].items() if a == v}
        total = sum(own.values())
        return max(own.get(u, 0) - d, 0) / total + d * len(own) / total * low(u) if total else low(u)

    def features(t):
        u = [code(w) for w in split(t)]
        r = [log(p(1, v, x) / p(0, v, x)) for v, x in zip(["begin", *u], u, strict=False)]
        k = toxicity.STRETCH
        return [sum(r) / len(r), max(sum(r[i : i + k]) for i in range(max(1, len(r) - k + 1))) / k] if r else [0, 0]

    return told, p, share, features


def test_model_equals_a_plain_one(spark):
    rng = np.random.default_rng(5)
    vocabulary, bad = [f"word{chr(97 + i % 26)}{i}" for i in range(60)], ["vilewretch", "vilewretches", "vilewretched", "foul"]
    texts, labels = [], []
    for i in range(240):
        words = list(rng.choice(vocabulary, int(rng.integers(1, 90))))
        labels.append(int(i % 4 == 0))
        for _ in range(labels[-1] * max(1, len(words) // 8)):
            words.insert(int(rng.integers(len(words) + 1)), str(rng.choice(bad)))
        texts.append(" ".join(words))
    every = [*texts, "foul foul vilewretcher", None, ""]
    counted = spark.createDataFrame(list(zip(texts, labels, strict=True)), "text string, toxic long").repartition(3)
    model = toxicity.model_of(counted, spark.createDataFrame([(t,) for t in every], "text string"))
    told, p, share, features = _plainly(texts, labels, every)
    assert len(told) == model.lexicon.plain >= 3
    asked = [*texts[:12], "vilewretchedly so foul", "foul", "never met before", "", None]
    assert np.allclose(model.features(pa.array(asked)), [features(t) for t in asked], atol=1e-9)
    for y in (0, 1):
        for v in [*told, "plain", "begin", "unmet"]:
            assert abs(sum(p(y, v, u) for u in share) - 1) < 1e-9


def test_pairs_keep_mass():
    """Of bigrams too, kept or not: a context seen three times and once with two words, one pair not kept."""
    below = np.array([0.2, 0.3, 0.5])
    for v, u, c in (([0, 0], [0, 1], [3.0, 1.0]), ([0], [0], [3.0])):
        m = toxicity.KneserNey(np.array(v), np.array(u), np.array(c), np.array([4.0, 0, 0, 0]), below)
        for context in range(4):
            logs = m.unseen(np.full(3, context), np.arange(3))
            logs[[b for a, b in zip(v, u, strict=True) if a == context]] = m.log_pair[[a == context for a in v]]
            assert abs(np.exp(logs).sum() - 1) < 1e-12


def test_copies_tell_nothing(spark):
    """Words of one text copied many times are no evidence for its class."""
    rng = np.random.default_rng(6)
    rows = [(" ".join(rng.choice(WORDS, 30)), int(i % 2)) for i in range(200)] + [("zebra quagga okapi " + " ".join(WORDS), 0)] * 300
    model = toxicity.model_of(spark.createDataFrame(rows, "text string, toxic long"), spark.createDataFrame(rows, "text string, toxic long"))
    assert model.lexicon.plain == 0 and abs(model.features(pa.array(["zebra quagga okapi"]))).max() < 0.5


def test_calibration_holds_on_held_out_labels(spark):
    """At the cut of 0.7, on rows whose labels the model has not seen."""
    sf = "/root/testdata/sf0.1"
    got = {r.doc_id: r for r in toxicity.toxicity(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")).collect()}
    truth = [(got[r.doc_id].predicted, r.toxic) for r in spark.read.parquet(f"{sf}/labels.parquet").collect() if got[r.doc_id].held_out]
    toxic, clean = ([p for p, t in truth if t == y] for y in (1, 0))
    assert sum(toxic) >= 0.9 * len(toxic) and sum(clean) <= 0.03 * len(clean) and len(toxic) > 100
