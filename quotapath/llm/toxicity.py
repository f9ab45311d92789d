"""Toxicity by two class-conditional Kneser-Ney bigram models.

The words of a text are mapped to expressions: a word that the labelled rows tell apart by class, else
the longest beginning of it that they do, else the one expression PLAIN.  Each class has an
interpolated Kneser-Ney bigram model over expressions: absolute discounts, a context's freed mass as its
backoff weight, continuation counts below, and below these the shares of the expressions among
all words of all documents, which both classes share.  Inside PLAIN every word has its shared
share, the same in both classes, so a rare word says nothing and an inflected one speaks for its
stem.  A text's features are differences of its length-normalised toxic and ordinary log-likelihoods,
over the whole text and over its most toxic stretch; a logistic curve, fitted on labelled rows that
the counts have not seen with both classes weighing the same, turns them into a score.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, batch, frequent, hashed_share, stage_table
from .hashtable import HashTable
from .langid import fold
from .wordvec import LOWER, WORDISH, Words, mix, powers, text_bytes

#: The classifier is fitted on about this many labelled documents a class (all, if there are fewer), chosen by id hash.
DOCS_PER_CLASS = 6000
#: Every third of them calibrates, the others are counted.
PARTS = 3
#: Expressions and pairs of them that the model keeps, at most: the most frequent.
MAX_UNITS, MAX_PAIRS = 1 << 18, 1 << 19
#: Expressions are kept if both classes together have met them in so many contexts.
CUTOFF = 6
#: ... if the classes' rates differ by so many standard errors, and by this factor.
DEVIATION, FACTOR = 5.0, 3.0
#: Beginnings of a word, in bytes; a word has those that are shorter than itself.
STEMS = (8, 7, 6, 5)
DISCOUNT = 0.75
STRETCH = 40
CUT = 0.7
FOLDS, HELD_OUT = 3, 1

_BEGIN = np.uint64(0x5BD1E9955BD1E995)


class Tokens:
    """Hashes of the words of a chunk, of the word before each (a mark at a text's start), and of stems."""

    def __init__(self, col: pa.Array):
        raw, at = text_bytes(col)
        self.raw = LOWER[raw]
        w = Words(self.raw, at, WORDISH)
        self.start, self.size = w.start, w.end - w.start
        self.word, self.first = w.hashes(), w.first
        self.before = np.empty_like(self.word)
        self.before[1:] = self.word[:-1]
        self.before[self.heads()] = _BEGIN
        self._total = None

    def heads(self) -> np.ndarray:
        """Places of the texts' first words."""
        return self.first[:-1][np.diff(self.first) > 0]

    def contexts(self) -> np.ndarray:
        """Hashes of the words with the two before them."""
        two = np.empty_like(self.before)
        two[1:] = self.before[:-1]
        two[self.heads()] = _BEGIN
        return mix(mix(two * np.uint64(0x9E3779B97F4A7C15) + self.before) + self.word)

    def stems(self, which: np.ndarray, k: int) -> np.ndarray:
        """Hashes of the first ``k`` bytes of the words given (longer than k, all)."""
        up, down = powers(len(self.raw) + 1)
        if self._total is None:
            self._total = np.zeros(len(self.raw) + 1, np.uint64)
            np.cumsum((self.raw.astype(np.uint64) + np.uint64(1)) * up[:-1], out=self._total[1:])
        at = self.start[which]
        return mix((self._total[at + k] - self._total[at]) * down[at] + np.uint64(k))


class Lexicon:
    """At most MAX_UNITS expressions; ``codes`` gives each word's, PLAIN (the last) if it has none."""

    def __init__(self, units: np.ndarray):
        self.units = HashTable(np.unique(units))
        self.plain = len(self.units.keys)
        #: Contexts are the expressions and the beginning of a text.
        self.begin = self.plain + 1

    def codes(self, t: Tokens) -> np.ndarray:
        out = np.full(len(t.word), self.plain, np.int64)
        left = np.arange(len(t.word))
        for k in (0, *STEMS):
            some = left[t.size[left] > k] if k else left
            at = self.units.find(t.stems(some, k) if k else t.word[some])
            out[some[at >= 0]] = at[at >= 0]
            left = left[out[left] == self.plain]
        return out

    def contexts(self, t: Tokens, codes: np.ndarray) -> np.ndarray:
        """The expression before each word."""
        out = np.empty_like(codes)
        out[1:] = codes[:-1]
        out[t.heads()] = self.begin
        return out


def _smoothed(n: np.ndarray, total: np.ndarray, lower: np.ndarray) -> np.ndarray:
    """Discounted shares of ``n`` in ``total``, by class; what the discounts free goes to ``lower``."""
    kept = np.maximum(n - DISCOUNT, 0) / total
    return kept + (1 - kept.sum(axis=0)) * lower


class KneserNey:
    """One class: P(u | v) over the expressions u after contexts v, of which there is one more.

    ``v, u, c``: the pairs that are kept and their counts; ``totals``: of each context, over all its pairs,
    kept or not; ``below``: the smoothed shares of continuation counts.  What is discounted or
    not kept goes to the level below, so every distribution sums to one.
    """

    def __init__(self, v, u, c, totals, below):
        n = len(below)
        part = np.maximum(c - DISCOUNT, 0) / np.maximum(totals, 1.0)[v]
        #: Each context's backoff weight.
        self.backoff = 1 - np.bincount(v, part, n + 1)
        self.below = below
        self.log_pair = np.log(part + self.backoff[v] * below[u])

    def unseen(self, v, u) -> np.ndarray:
        """log P(u | v) of pairs that are not kept."""
        return np.log(self.backoff[v] * self.below[u])


class Model:
    """The lexicon, both classes' models over the same kept pairs, and the curve."""

    def __init__(self, lexicon: Lexicon, v, u, counts, totals, kinds, shared):
        """counts, totals, kinds: two columns, the ordinary class first; shared: of every expression."""
        self.lexicon = lexicon
        below = _smoothed(kinds, np.maximum(kinds.sum(axis=0), 1), shared[:, None])
        key = v * (lexicon.plain + 1) + u
        order = np.argsort(key)
        self.key, v, u, counts = key[order], v[order], u[order], counts[order]
        self.classes = [KneserNey(v, u, counts[:, k], totals[:, k], below[:, k]) for k in (0, 1)]
        self.log_pair = np.stack([m.log_pair for m in self.classes], axis=1)
        self.curve = np.zeros(3)

    def logs(self, t: Tokens) -> np.ndarray:
        """(words, 2): log P(word | word before) in the ordinary and the toxic class, but for the share of a
        word inside its expression, which is the same in both."""
        u = self.lexicon.codes(t)
        v = self.lexicon.contexts(t, u)
        out = np.stack([m.unseen(v, u) for m in self.classes], axis=1)
        if len(self.key):
            key = v * (self.lexicon.plain + 1) + u
            at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
            met = self.key[at] == key
            out[met] = self.log_pair[at[met]]
        return out

    def features(self, col: pa.Array) -> np.ndarray:
        """Toxic less ordinary log-likelihood a word: of each whole text, and of its most toxic STRETCH words."""
        t = Tokens(col)
        n = np.diff(t.first)
        out = np.zeros((len(n), 2))
        some = np.flatnonzero(n)
        if not len(some):
            return out
        logs = self.logs(t)
        total = np.concatenate(([0.0], np.cumsum(logs[:, 1] - logs[:, 0])))
        out[some, 0] = (total[t.first[some + 1]] - total[t.first[some]]) / n[some]
        begins = np.arange(len(t.word))
        last = np.repeat(t.first[1:], n)
        ends = np.minimum(begins + STRETCH, last)
        whole = (begins + STRETCH <= last) | (begins == np.repeat(t.first[:-1], n))
        mean = np.where(whole, (total[ends] - total[begins]) / STRETCH, -np.inf)
        out[some, 1] = np.maximum.reduceat(mean, t.first[some])
        return out

    def score(self, col: pa.Array) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.curve[0] + self.features(col) @ self.curve[1:], -60, 60)))


def _shared(docs: DataFrame, units: np.ndarray) -> np.ndarray:
    """Share of each of the ``units`` among the words of all documents, counted exactly, one added to each.

    A word counts for the longest of the units that it has.  The units are known before the pass,
    so each task counts those alone, by hash.
    """
    lexicon = Lexicon(units)
    held = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches):
        from .common import chunks

        seen = np.zeros(lexicon_size, np.int64)
        for part in chunks(batches, "text"):
            seen += np.bincount(held.value.codes(Tokens(part.column("text"))), minlength=lexicon_size)
        at = np.flatnonzero(seen)
        yield batch(["unit", "k"], [pa.array(at.astype(np.int32)), pa.array(seen[at])])

    lexicon_size = lexicon.plain + 1
    got = docs.select("text").mapInArrow(run, "unit int, k long").groupBy("unit").agg(F.sum("k").alias("k")).toArrow()
    out = np.zeros(lexicon_size)
    out[got.column("unit").to_numpy()] = got.column("k").to_numpy()
    return (out[lexicon.units.find(units)] + 1) / max(1.0, out.sum())


def _distinct_heads(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, heads): ``order`` sorts h, ``heads`` are the places where a new value begins in it."""
    order = np.argsort(h, kind="stable")
    return order, np.flatnonzero(np.concatenate(([True], np.diff(h[order]) > 0)))


def _by_class(h: np.ndarray, toxic: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(a place of each distinct h, its ordinary rows, its toxic ones)."""
    order, head = _distinct_heads(h)
    one = np.add.reduceat(toxic[order].astype(np.int64), head)
    return order[head], np.diff(np.append(head, len(order))) - one, one


def _words_met(sample: DataFrame) -> DataFrame:
    """``(w, k0, k1)``: in how many different contexts (of two words before it) each class has a word."""

    def make():
        def step(part):
            t = Tokens(part.column("text"))
            if not len(t.word):
                return None
            h = t.contexts()
            pick, c0, c1 = _by_class(h, np.repeat(part.column("toxic").to_numpy(), np.diff(t.first)))
            return batch(["w", "h", "c0", "c1"], [pa.array(t.word[pick].view(np.int64)), pa.array(h[pick].view(np.int64)), pa.array(c0 > 0), pa.array(c1 > 0)])

        return step

    met = arrow_map(sample.select("text", "toxic"), make, "w long, h long, c0 boolean, c1 boolean")
    met = met.groupBy("w", "h").agg(F.max("c0").alias("c0"), F.max("c1").alias("c1"))
    return met.groupBy("w").agg(F.sum(F.col("c0").cast("long")).alias("k0"), F.sum(F.col("c1").cast("long")).alias("k1"))


def _stem_table(sample: DataFrame) -> DataFrame:
    """``(w, unit)``: the stems of every word."""

    def make():
        def step(part):
            t = Tokens(part.column("text"))
            word, unit = [], []
            for k in STEMS:
                long = np.flatnonzero(t.size > k)
                order, head = _distinct_heads(t.word[long])
                if len(long):
                    long = long[order[head]]
                    word.append(t.word[long])
                    unit.append(t.stems(long, k))
            return batch(["w", "unit"], [pa.array(np.concatenate(x).view(np.int64)) for x in (word, unit)]) if word else None

        return step

    return arrow_map(sample.select("text"), make, "w long, unit long").distinct()


def _lexicon(counted: DataFrame) -> Lexicon:
    """Words and stems that the classes differ in: a two-sample test of their rates of distinct contexts.

    Copies of a text bring no new contexts, so they make nothing significant.
    """
    by_word = stage_table(_words_met(counted), "toxic-words")
    by_stem = _stem_table(counted).join(by_word, "w").groupBy("unit").agg(F.sum("k0").alias("k0"), F.sum("k1").alias("k1"))
    n0, n1 = (float(x or 0) + 1 for x in by_word.agg(F.sum("k0"), F.sum("k1")).first())
    r0, r1, n = F.col("k0") / n0, F.col("k1") / n1, F.col("k0") + F.col("k1")
    error = F.sqrt(n / (n0 + n1) * (1 / n0 + 1 / n1))
    # Half a context is added to both: a factor between counts of 0 and 1 is none.
    ratio = ((F.col("k1") + 0.5) / n1) / ((F.col("k0") + 0.5) / n0)
    units = by_word.withColumnRenamed("w", "unit").union(by_stem).groupBy("unit").agg(F.sum("k0").alias("k0"), F.sum("k1").alias("k1"))
    told = units.withColumn("n", n).where((F.abs(r1 - r0) >= DEVIATION * error) & ((ratio >= FACTOR) | (ratio <= 1 / FACTOR)))
    return Lexicon(frequent(told, "n", MAX_UNITS, CUTOFF).select("unit").toArrow().column("unit").to_numpy().view(np.uint64))


def _columns(df: DataFrame, *names: str) -> list[np.ndarray]:
    got = df.select(*names).toArrow()
    return [got.column(n).to_numpy() for n in names]


def _expression_pairs(counted: DataFrame, lexicon: Lexicon) -> DataFrame:
    """``(v, u, c0, c1)``: counts by class of the pairs of expressions."""
    held = counted.sparkSession.sparkContext.broadcast(lexicon)

    def make():
        def step(part):
            t = Tokens(part.column("text"))
            if not len(t.word):
                return None
            u = held.value.codes(t)
            v = held.value.contexts(t, u)
            pick, c0, c1 = _by_class(v * (held.value.plain + 1) + u, np.repeat(part.column("toxic").to_numpy(), np.diff(t.first)))
            return batch(["v", "u", "c0", "c1"], [pa.array(x) for x in (v[pick], u[pick], c0, c1)])

        return step

    return arrow_map(counted.select("text", "toxic"), make, "v long, u long, c0 long, c1 long").groupBy("v", "u").agg(F.sum("c0").alias("c0"), F.sum("c1").alias("c1"))


def _expression_shares(docs: DataFrame, lexicon: Lexicon) -> np.ndarray:
    """Shared shares of the expressions, PLAIN's the rest; they sum to one."""
    own = _shared(docs, lexicon.units.keys)
    out = np.append(own, max(1 - own.sum(), 1e-9))
    return out / out.sum()


def model_of(counted: DataFrame, docs: DataFrame) -> Model:
    """The two class models of ``counted(text, toxic)`` over the shared counts of ``docs(text)``."""
    lexicon = _lexicon(counted)
    size = lexicon.plain + 1
    pairs = stage_table(_expression_pairs(counted, lexicon), "toxic-pairs")
    totals, kinds = np.zeros((size + 1, 2)), np.zeros((size, 2))
    some = [F.sum(f"c{k}").alias(f"c{k}") for k in (0, 1)]
    v, *c = _columns(pairs.groupBy("v").agg(*some), "v", "c0", "c1")
    totals[v] = np.stack(c, axis=1)
    some = [F.sum((F.col(f"c{k}") > 0).cast("long")).alias(f"c{k}") for k in (0, 1)]
    u, *c = _columns(pairs.groupBy("u").agg(*some), "u", "c0", "c1")
    kinds[u] = np.stack(c, axis=1)
    v, u, c0, c1 = _columns(frequent(pairs.withColumn("n", F.col("c0") + F.col("c1")), "n", MAX_PAIRS), "v", "u", "c0", "c1")
    return Model(lexicon, v, u, np.stack((c0, c1), axis=1).astype(float), totals, kinds, _expression_shares(docs, lexicon))


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """Weights of a ridge logistic regression by Newton steps; intercept first."""
    scale = np.maximum(np.abs(x).max(axis=0), 1e-9)
    a = np.column_stack((np.ones(len(x)), x / scale))
    b = np.zeros(a.shape[1])
    ridge = np.diag([1e-3, *[1e-3] * x.shape[1]])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ b, -40, 40)))
        grad = a.T @ (weight * (y - p)) - ridge @ b
        hess = (a * (weight * p * (1 - p))[:, None]).T @ a + ridge
        step = np.linalg.solve(hess, grad)
        b += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-6:
            break
    return np.concatenate(([b[0]], b[1:] / scale))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = DOCS_PER_CLASS) -> Model | None:
    """A model from ``docs(doc_id, text)`` and ``labels(doc_id, toxic)``; None unless both classes have rows.

    Labels of a document that disagree count as toxic.  The sample of labelled rows is bounded;
    the shared backoff counts are those of all documents given.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    own = labels.where("doc_id is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("_id")).agg((F.max("toxic") > 0).cast("long").alias("toxic"))
    own = stage_table(own, "toxic-labels")
    size = {r["toxic"]: r["count"] for r in own.groupBy("toxic").count().collect()}
    if len(size) < 2:
        return None
    picked = own.where(hashed_share("_id", F.when(F.col("toxic") == 1, min(1.0, per_class / size[1])).otherwise(min(1.0, per_class / size[0]))))
    sample = docs.join(F.broadcast(picked), F.col("doc_id") == F.col("_id")).withColumn("test", F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(PARTS)) == 0)
    sample = stage_table(sample.select("text", "toxic", "test"), "toxic-sample")
    model = model_of(sample.where("not test"), docs)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        def step(part):
            f = held.value.features(part.column("text"))
            return batch(["toxic", "f0", "f1"], [part.column("toxic"), pa.array(f[:, 0]), pa.array(f[:, 1])])

        return step

    y, f0, f1 = _columns(arrow_map(sample.where("test").select("text", "toxic"), make, "toxic long, f0 double, f1 double"), "toxic", "f0", "f1")
    if len(np.unique(y)) == 2:
        # Both classes weigh the same: the score is the likelihood's answer, whatever share of the labels is toxic.
        weight = 0.5 / np.array([(y == 0).sum(), (y == 1).sum()])[y]
        model.curve = _logistic(np.column_stack((f0, f1)), y.astype(float), weight * len(y))
    return model


def score(docs: DataFrame, model: Model | None) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, score, predicted)`` over whole texts.

    Null, empty and wordless texts have the score of no evidence.  Without a model: 0.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        def step(part):
            s = held.value.score(part.column("text")) if held.value else np.zeros(part.num_rows)
            return batch(["doc_id", "score", "predicted"], [part.column("doc_id"), pa.array(s), pa.array((s >= CUT).astype(np.int32))])

        return step

    return arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id long, score double, predicted int")


def toxicity(docs: DataFrame, labels: DataFrame, per_class: int = DOCS_PER_CLASS) -> DataFrame:
    """Learn labels outside the held-out fold, score every row: ``(doc_id, held_out, score, predicted)``."""
    model = fit(docs, labels.where(fold(FOLDS) != HELD_OUT), per_class)
    return score(docs, model).select("doc_id", F.coalesce(fold(FOLDS) == HELD_OUT, F.lit(False)).alias("held_out"), "score", "predicted")


def drop_toxic(docs: DataFrame, labels: DataFrame, per_class: int = DOCS_PER_CLASS) -> DataFrame:
    """The documents that are not predicted toxic; all columns stay."""
    model = fit(docs, labels.where(fold(FOLDS) != HELD_OUT), per_class)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        def step(part):
            if held.value is None:
                return part
            return part.filter(pa.array(held.value.score(part.column("text")) < CUT))

        return step

    return arrow_map(docs, make, docs.schema)
