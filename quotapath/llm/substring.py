"""Removal of repeated passages: compressed FM-index per shard, matching statistics of streamed text.

A window of ``WIDTH`` words is repeated if it also starts in a document of smaller id.  Every window
has an anchor, the least hash of its runs of ``ANCHOR`` words, so equal windows meet at equal anchors;
consecutive windows of one anchor form a segment.

* An anchor in one document only is done with.
* The distinct segments of any other anchor go to one shard.  Its FM-index holds those that a
  later document could repeat; those of all documents but an anchor's first are streamed against it.
  Matching statistics give the length of the longest match of each word on, and the windows
  whose match has full width are reported as intervals, with the least document that has them.
  Documents that have a segment in common share its answer, so no task holds more than
  the distinct segments of its anchors, however many copies there are.
* An anchor of more than ``CROWD`` distinct segments has its windows met by hash instead, with
  minima taken before the shuffle: no bound on a group is needed there.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, batch, small_side, stage_table
from .fmindex import FMIndex
from .wordvec import SPACE, Words, mix, powers, text_bytes, window_hashes

WIDTH = 50
ANCHOR = 16
#: Distinct segments of one anchor that one index takes at most.
CROWD = 20_000
#: Words of segments that a shard's index takes before the next one is begun.
SHARD_WORDS = 200_000
#: Rows of narrow tables that are broadcast at most; beyond it they are joined by shuffle.
MAX_BROADCAST = 1_000_000


def _words(col: pa.Array) -> Words:
    raw, at = text_bytes(col)
    return Words(raw, at, ~SPACE)


def _sliding_least(g: np.ndarray, span: int) -> np.ndarray:
    """Place of the least of each ``span`` neighbours, the first of equal ones."""
    at, have = np.arange(len(g)), 1
    while have < span:
        step = min(have, span - have)
        a, b = at[:-step], at[step:]
        at = np.where(g[b] < g[a], b, a)
        have += step
    return at


def segments(col: pa.Array, width: int, anchor: int) -> tuple[np.ndarray, ...] | None:
    """(anchor hash, content hash, row, first word in the row, windows) of all segments of a chunk."""
    w = _words(col)
    h = w.hashes()
    if len(h) < width:
        return None
    n = np.diff(w.first)
    g = window_hashes(h, anchor)
    of = _sliding_least(g, width - anchor + 1)
    last = np.repeat(w.first[1:], n)[: len(of)]
    win = np.flatnonzero(np.arange(len(of)) + width <= last)
    if not len(win):
        return None
    a = of[win]
    head = np.flatnonzero(np.concatenate(([True], (a[1:] != a[:-1]) | (win[1:] != win[:-1] + 1))))
    count = np.diff(np.append(head, len(win)))
    begin = win[head]
    up, down = powers(len(h) + 1)
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum((h | np.uint64(1)) * up[:-1], out=total[1:])
    content = mix((total[begin + count + width - 1] - total[begin]) * down[begin] + count.astype(np.uint64))
    row = np.repeat(np.arange(len(n)), n)[begin]
    return g[a[head]], content, row, begin - w.first[row], count


def _segment_table(docs: DataFrame, width: int, anchor: int) -> DataFrame:
    def make():
        def step(part):
            got = segments(part.column("text"), width, anchor)
            if got is None:
                return None
            a, c, row, begin, count = got
            at = pa.array(row)
            return batch(
                ["a", "c", "doc", "tk", "begin", "n"],
                [pa.array(a.view(np.int64)), pa.array(c.view(np.int64)), part.column("doc_id").take(at), part.column("tk").take(at), pa.array(begin.astype(np.int32)), pa.array(count.astype(np.int32))],
            )

        return step

    return arrow_map(docs, make, "a long, c long, doc long, tk int, begin int, n int")


def _fetch(docs: DataFrame, contents: DataFrame, width: int, max_broadcast: int) -> DataFrame:
    """``(a, c, doc, kept, asked, words)``: the words, as hashes, of the segments of ``contents``."""
    # Rows of one document come together; a document has no more segments than words.
    wanted = contents.groupBy(F.col("doc").alias("_doc"), F.col("tk").alias("_tk")).agg(F.collect_list(F.struct("a", "c", "begin", "n", "kept", "asked")).alias("want"))
    if contents.count() <= max_broadcast:
        wanted = F.broadcast(wanted)
    both = docs.join(wanted, (F.col("doc_id") == F.col("_doc")) & (F.col("tk") == F.col("_tk"))).select("doc_id", "text", "want")

    def make():
        def step(part):
            w = _words(part.column("text"))
            h = w.hashes().view(np.int64)
            want = part.column("want")
            x = want.flatten()
            row = np.repeat(np.arange(part.num_rows), pc.list_value_length(want).to_numpy(zero_copy_only=False))
            n = x.field("n").to_numpy(zero_copy_only=False).astype(np.int64) + width - 1
            offs = np.concatenate(([0], np.cumsum(n)))
            at = np.repeat(w.first[row] + x.field("begin").to_numpy(zero_copy_only=False) - offs[:-1], n) + np.arange(offs[-1])
            lists = pa.ListArray.from_arrays(pa.array(offs.astype(np.int32)), pa.array(h[at]))
            return batch(["a", "c", "doc", "kept", "asked", "words"], [x.field("a"), x.field("c"), part.column("doc_id").take(pa.array(row)), x.field("kept"), x.field("asked"), lists])

        return step

    return arrow_map(both, make, "a long, c long, doc long, kept boolean, asked boolean, words array<long>")


_RUNS = "array<struct<at:int,n:int,least:long>>"


def runs_of(length: np.ndarray, least: np.ndarray, width: int) -> list[dict]:
    """Intervals of windows whose match is of full width, by the least document that has them."""
    whole = length >= width
    head = np.flatnonzero(np.concatenate(([True], (least[1:] != least[:-1]) | (whole[1:] != whole[:-1])))) if len(least) else np.zeros(0, np.int64)
    n = np.diff(np.append(head, len(least)))
    own = whole[head]
    return [{"at": a, "n": k, "least": v} for a, k, v in zip(head[own].tolist(), n[own].tolist(), least[head[own]].tolist(), strict=True)]


def _search(words: DataFrame, width: int, shard_words: int) -> DataFrame:
    """``(a, c, runs)``: the repeated windows of each segment, by FM-indexes over whole anchors."""
    kind = pa.list_(pa.struct([("at", pa.int32()), ("n", pa.int32()), ("least", pa.int64())]))

    def solve(rows):
        index = FMIndex([r[5] for r in rows if r[3]], np.array([r[2] for r in rows if r[3]], np.int64), width)
        asked = [r for r in rows if r[4]]
        found = [runs_of(length, least, width) for length, least in index.matching_statistics([r[5] for r in asked])]
        out = [(r[0], r[1], f) for r, f in zip(asked, found, strict=True) if f]
        a, c, runs = zip(*out, strict=True) if out else ((), (), ())
        return batch(["a", "c", "runs"], [pa.array(a, pa.int64()), pa.array(c, pa.int64()), pa.array(runs, kind)])

    def run(batches):
        rows, held = [], 0
        for part in batches:
            lists = part.column("words")
            flat, offs = lists.values.to_numpy().view(np.uint64), lists.offsets.to_numpy()
            for k, r in enumerate(zip(*(part.column(x).to_pylist() for x in ("a", "c", "doc", "kept", "asked")), strict=True)):
                if held >= shard_words and r[0] != rows[-1][0]:
                    yield solve(rows)
                    rows, held = [], 0
                rows.append((*r, flat[offs[k] : offs[k + 1]].copy()))
                held += len(rows[-1][5])
        if rows:
            yield solve(rows)

    return words.repartition("a").sortWithinPartitions("a").mapInArrow(run, f"a long, c long, runs {_RUNS}")


def _meet(words: DataFrame, width: int) -> DataFrame:
    """``(a, c, runs)`` for crowded anchors: windows meet by hash, minima are taken before the shuffle."""

    def make():
        def step(part):
            lists = part.column("words")
            flat, offs = lists.values.to_numpy().view(np.uint64), lists.offsets.to_numpy()
            a, c, at, h, doc = [], [], [], [], []
            for k, (x, y, d) in enumerate(zip(part.column("a").to_pylist(), part.column("c").to_pylist(), part.column("doc").to_pylist(), strict=True)):
                v = window_hashes(flat[offs[k] : offs[k + 1]], width)
                h.append(v)
                at.append(np.arange(len(v)))
                for col, value in ((a, x), (c, y), (doc, d)):
                    col.append(np.full(len(v), value, np.int64))
            a, c, at, h, doc = (np.concatenate(v) for v in (a, c, at, h, doc))
            return batch(["a", "c", "at", "h", "doc"], [pa.array(a), pa.array(c), pa.array(at.astype(np.int32)), pa.array(h.view(np.int64)), pa.array(doc)])

        return step

    schema = "a long, c long, at int, h long, doc long"
    windows = words.mapInArrow(lambda batches: (make_step(p) for make_step in [make()] for p in batches if p.num_rows), schema)
    least = windows.groupBy("a", "h").agg(F.min("doc").alias("least"))
    met = windows.join(least, ["a", "h"])
    return met.groupBy("a", "c").agg(F.sort_array(F.collect_list(F.struct("at", F.lit(1).alias("n"), "least"))).alias("runs"))


def covered(docs: DataFrame, width: int = WIDTH, anchor: int = ANCHOR, crowd: int = CROWD, shard_words: int = SHARD_WORDS, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """``docs(doc_id, text, tk)`` -> ``(doc, tk, begin, end)``: word spans that repeated windows cover."""
    rows = stage_table(_segment_table(docs, width, anchor), "segments")
    met = rows.groupBy("a").agg(F.min("doc").alias("lo"), F.max("doc").alias("hi")).where("lo < hi")
    met, _ = small_side(stage_table(met, "anchors"), max_broadcast)
    shared = rows.where("doc is not null").join(met, "a")
    # What only the last document of an anchor has, no later one repeats; what only the first has, repeats nothing.
    first = F.min(F.struct("doc", "tk", "begin", "n")).alias("x")
    contents = shared.groupBy("a", "c").agg(first, F.max("doc").alias("last"), F.first("lo").alias("lo"), F.first("hi").alias("hi"))
    contents = contents.select("a", "c", "x.*", (F.col("x.doc") < F.col("hi")).alias("kept"), (F.col("last") > F.col("lo")).alias("asked"))
    words = stage_table(_fetch(docs, stage_table(contents, "contents"), width, max_broadcast), "segment-words")
    crowded, _ = small_side(words.groupBy("a").count().where(F.col("count") > crowd).select("a"), max_broadcast)
    runs = _search(words.join(crowded, "a", "left_anti"), width, shard_words).union(_meet(words.join(crowded, "a", "left_semi"), width))
    hit = shared.where("doc > lo").drop("lo", "hi").join(stage_table(runs, "runs"), ["a", "c"]).withColumn("r", F.explode("runs")).where("r.least < doc")
    return hit.select("doc", "tk", (F.col("begin") + F.col("r.at")).alias("begin"), (F.col("begin") + F.col("r.at") + F.col("r.n") + (width - 1)).alias("end"))


def _merged(spans: DataFrame) -> DataFrame:
    """``(doc, tk, spans)``: the spans of a document in order, those that meet joined."""
    grouped = spans.groupBy(F.col("doc").alias("_doc"), F.col("tk").alias("_tk")).agg(F.collect_list(F.struct("begin", "end")).alias("spans"))
    kind = pa.list_(pa.struct([("begin", pa.int32()), ("end", pa.int32())]))

    def join(spans):
        out: list[dict] = []
        for s in sorted(spans, key=lambda s: s["begin"]):
            if out and s["begin"] <= out[-1]["end"]:
                out[-1]["end"] = max(out[-1]["end"], s["end"])
            else:
                out.append(dict(s))
        return out

    def run(batches):
        for part in batches:
            yield batch(["_doc", "_tk", "spans"], [part.column("_doc"), part.column("_tk"), pa.array([join(s) for s in part.column("spans").to_pylist()], kind)])

    return grouped.mapInArrow(run, "_doc long, _tk int, spans array<struct<begin:int,end:int>>")


def remove_repeats(docs: DataFrame, width: int = WIDTH, digest: bool = False, max_broadcast: int = MAX_BROADCAST, **search) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, text, n_words, n_removed)``: texts without repeated passages.

    A word (a run without white space) goes if a window of ``width`` consecutive words that covers it
    also starts in a document of smaller id; what is left is joined by one blank.  ``digest``:
    ``kept_sha256`` in place of the text.  Null and empty texts have no words.  Repeated rows
    do not repeat each other, as their ids are equal; a null id is neither smaller nor larger.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.hash("text").alias("tk"))
    spans = stage_table(_merged(covered(docs, width, max_broadcast=max_broadcast, **search)), "repeats")
    if spans.agg(F.coalesce(F.sum(F.size("spans")), F.lit(0))).first()[0] <= max_broadcast:
        spans = F.broadcast(spans)
    both = docs.join(spans, (F.col("doc_id") == F.col("_doc")) & (F.col("tk") == F.col("_tk")), "left").select("doc_id", "text", "spans")
    last = "kept_sha256" if digest else "text"

    def make():
        def step(part):
            kept, n, gone = [], [], []
            for text, spans in zip(part.column("text").to_pylist(), part.column("spans").to_pylist(), strict=True):
                words = (text or "").encode().split()
                n.append(len(words))
                for s in reversed(spans or ()):
                    del words[s["begin"] : s["end"]]
                gone.append(n[-1] - len(words))
                out = b" ".join(words)
                kept.append(hashlib.sha256(out).hexdigest() if digest else out.decode())
            return batch(["doc_id", "n_words", "n_removed", last], [part.column("doc_id"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())])

        return step

    return arrow_map(both, make, f"doc_id long, n_words long, n_removed long, {last} string")
