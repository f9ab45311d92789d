"""Language identification by word-first backoff.

A word that the model knows counts by its log frequency in each language.  Any other word falls
back to its character n-grams, the longest first: the first length of which some n-gram is known
decides.  Words and n-grams are met by hash in vectorised form.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, batch, frequent, hashed_share, stage_table
from .hashtable import HashTable
from .wordvec import mix, powers

#: Training takes about this many labelled documents a language (all, if there are fewer), chosen by id hash.
DOCS_PER_LANGUAGE = 1500
LONGEST = 5
#: Known words, and known n-grams of each length, at most.
MAX_WORDS, MAX_GRAMS = 1 << 17, 1 << 16
#: The score is a posterior over this many words of evidence at most.
EVIDENCE = 40
_STEP = [np.uint64(pow(0x9E3779B97F4A7C15, j + 1, 1 << 64)) for j in range(LONGEST)]
FOLDS, HELD_OUT = 4, 2


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


class Letters:
    """Words (runs of letters, lower case) of a chunk of texts as code points."""

    def __init__(self, texts: list[str | None]):
        low = [(t or "").lower() for t in texts]
        cp = np.frombuffer(("\n" + "\n".join(low) + "\n").encode("utf-32-le", "surrogatepass"), np.uint32)
        ok = _letters()[cp]
        self.sym = np.where(ok, cp, 0).astype(np.uint64) + np.uint64(1)
        self.start = np.flatnonzero(ok[1:] & ~ok[:-1]) + 1
        self.end = np.flatnonzero(ok[:-1] & ~ok[1:]) + 1
        at = np.cumsum([1, *(len(t) + 1 for t in low)])
        self.first = np.searchsorted(self.start, at)

    def words(self) -> np.ndarray:
        up, down = powers(len(self.sym) + 1)
        total = np.zeros(len(self.sym) + 1, np.uint64)
        np.cumsum(self.sym * up[:-1], out=total[1:])
        return mix((total[self.end] - total[self.start]) * down[self.start] ^ (self.end - self.start).astype(np.uint64))

    def grams(self, words: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(index into ``words``, hash) of the n-grams of the words given, with a blank at both ends."""
        s, times = self.start[words] - 1, np.maximum(self.end[words] - self.start[words] + 3 - n, 0)
        owner = np.repeat(np.arange(len(words)), times)
        at = s[owner] + np.arange(len(owner)) - np.concatenate(([0], np.cumsum(times)[:-1]))[owner] if len(owner) else owner
        h = np.zeros(len(owner), np.uint64)
        for j in range(n):
            h += self.sym[at + j] * _STEP[j]
        return owner, mix(h)


class Model:
    def __init__(self, languages: list[str], tables: dict[int, tuple[np.ndarray, np.ndarray]]):
        """tables: 0 -> words, n -> n-grams, as (hashes, log frequencies by language)."""
        self.languages = languages
        self.tables = {n: (HashTable(keys), logs) for n, (keys, logs) in tables.items()}

    def score(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        x = Letters(texts)
        count = np.diff(x.first)
        k = len(self.languages)
        if not k:
            return ["und"] * len(texts), np.zeros(len(texts))
        got = np.zeros((len(x.start), k), np.float32)
        table, logs = self.tables[0]
        at = table.find(x.words())
        got[at >= 0] = logs[at[at >= 0]]
        left = np.flatnonzero(at < 0)
        for n in range(LONGEST, 0, -1):
            if not len(left):
                break
            owner, h = x.grams(left, n)
            table, logs = self.tables[n]
            at = table.find(h)
            owner, at = owner[at >= 0], at[at >= 0]
            hits = np.bincount(owner, minlength=len(left))
            done = hits > 0
            for c in range(k):
                got[left[done], c] = (np.bincount(owner, logs[at, c], len(left))[done] / hits[done]).astype(np.float32)
            left = left[~done]
        total = np.zeros((len(texts), k))
        some = np.flatnonzero(count)
        if len(some):
            total[some] = np.add.reduceat(got, x.first[some], axis=0, dtype=np.float64)
        mean = total / np.maximum(count, 1)[:, None] * np.minimum(count, EVIDENCE)[:, None]
        p = np.exp(mean - mean.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        best = p.argmax(axis=1)
        return [self.languages[b] if n else "und" for b, n in zip(best.tolist(), count.tolist(), strict=True)], np.where(count > 0, p.max(axis=1), 0.0)


def fold(folds: int):
    """The contract's fold of a document: CRC-32 of its id as text."""
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % folds


def _counts(docs: DataFrame, languages: list[str]) -> DataFrame:
    code = {x: i for i, x in enumerate(languages)}

    def make():
        def step(part):
            x = Letters(part.column("text").to_pylist())
            lang = np.array([code[v] for v in part.column("lang").to_pylist()])
            of_word = np.repeat(lang, np.diff(x.first))
            everything = np.arange(len(x.start))
            out = []
            for n in range(LONGEST + 1):
                owner, h = (everything, x.words()) if n == 0 else x.grams(everything, n)
                both = np.stack((of_word[owner].astype(np.uint64), h))
                order = np.lexsort(both[::-1])
                both = both[:, order]
                head = np.flatnonzero(np.concatenate(([True], (both[:, 1:] != both[:, :-1]).any(axis=0)))) if len(order) else order
                out.append((np.full(len(head), n), both[0, head], both[1, head], np.diff(np.append(head, len(order)))))
            n, c, h, k = (np.concatenate(v) for v in zip(*out, strict=True))
            return batch(["n", "c", "h", "k"], [pa.array(n.astype(np.int32)), pa.array(c.astype(np.int32)), pa.array(h.view(np.int64)), pa.array(k.astype(np.int64))])

        return step

    return arrow_map(docs.select("text", "lang"), make, "n int, c int, h long, k long").groupBy("n", "h", "c").agg(F.sum("k").alias("k"))


def fit(docs: DataFrame, per_language: int = DOCS_PER_LANGUAGE) -> Model:
    """A model from ``docs(doc_id, text, lang)``: of the rows with a language, about ``per_language`` of each.

    The sample is that of least id hash, the same at every partitioning.  Its counts are
    summed on the executors; the driver gets the most frequent words and n-grams only.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang").where("lang is not null and text is not null")
    sizes = {r["lang"]: r["count"] for r in docs.groupBy("lang").count().collect()}
    languages = sorted(sizes)
    if not languages:
        return Model([], {})
    share = F.create_map(*(F.lit(x) for g, n in sizes.items() for x in (g, min(1.0, per_language / n))))
    sample = docs.where(hashed_share("doc_id", share[F.col("lang")]))
    k = len(languages)
    counts = _counts(sample, languages).groupBy("n", "h").agg(F.sum("k").alias("all"), *(F.coalesce(F.sum(F.when(F.col("c") == i, F.col("k"))), F.lit(0)).alias(f"k{i}") for i in range(k))).where("all > 1")
    counts = stage_table(counts, "language-counts")
    top = frequent(counts.where("n = 0"), "all", MAX_WORDS).union(frequent(counts.where("n > 0"), "all", MAX_GRAMS, by="n")).toArrow()
    n, h = top.column("n").to_numpy(), top.column("h").to_numpy().view(np.uint64)
    c = np.stack([top.column(f"k{i}").to_numpy() for i in range(k)], axis=1).astype(np.float64)
    tables = {}
    for level in range(LONGEST + 1):
        own = c[n == level]
        tables[level] = (h[n == level], np.log((own + 0.5) / (own.sum(axis=0) + 0.5 * (len(own) + 1))).astype(np.float32))
    return Model(languages, tables)


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, lang_pred, score)``.

    ``und`` and 0 for a null text, one without a letter, or a model without languages; a text
    of letters that the model has never met goes to one language with a nearly even score.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        own = held.value

        def step(part):
            lang, score = own.score(part.column("text").to_pylist())
            return batch(["doc_id", "lang_pred", "score"], [part.column("doc_id"), pa.array(lang, pa.string()), pa.array(score, pa.float64())])

        return step

    return arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id long, lang_pred string, score double", max_bytes=1 << 20)


def identify(docs: DataFrame, per_language: int = DOCS_PER_LANGUAGE) -> DataFrame:
    """Fit on the folds other than ``HELD_OUT``, predict every row: ``(doc_id, held_out, lang_pred, score)``."""
    model = fit(docs.where(fold(FOLDS) != HELD_OUT), per_language)
    got = predict(docs, model)
    return got.select("doc_id", F.coalesce(fold(FOLDS) == HELD_OUT, F.lit(False)).alias("held_out"), "lang_pred", "score")
