"""SimHash near-duplicate detection over deletion-variant signatures.

A fingerprint of 64 bits is cut into two segments of 32 bits.  Fingerprints that differ in at
most three bits differ in at most one bit in one of the segments, so both share a variant of
it with one bit blanked.  All 2 x 32 one-wildcard variants are indexed, met by equality and
verified; no pair of a bucket is emitted twice, and only a spanning forest of its links is.

A bucket above ``DIRECT`` distinct fingerprints is not held: its members pass on and meet again
under a second variant of the other segment, cut into halves of 16 bits.  Two levels leave 18
bits free, so a bucket there holds at most 2^18 distinct fingerprints, whatever the input.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, batch, small_side, stage_table
from .components import connected_components
from .wordvec import text_bytes

#: Fixed values of the XXH64 definition.
P1, P2, P3, P4, P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))

RADIUS = 3
DIRECT = 4096
_LANE = np.uint64(0x0101010101010101)


def _rot(x: np.ndarray, r: int) -> np.ndarray:
    return (x << np.uint64(r)) | (x >> np.uint64(64 - r))


def xxh64_spans(raw: bytes, start: np.ndarray, end: np.ndarray, seed: int) -> np.ndarray:
    """XXH64 of raw[start:end] for every span: vectorised by length, library calls from 32 bytes on."""
    out = np.zeros(len(start), np.uint64)
    pad = np.frombuffer(raw + b"\0" * 8, np.uint8)
    n = len(pad) - 7
    u64 = np.ndarray((n,), "<u8", pad.data, strides=(1,))
    u32 = np.ndarray((n,), "<u4", pad.data, strides=(1,))
    size = np.minimum(end - start, 32).astype(np.int16)
    order = np.argsort(size, kind="stable")
    cut = np.searchsorted(size[order], np.arange(34))
    for m in range(32):
        pick = order[cut[m] : cut[m + 1]]
        if not len(pick):
            continue
        at = start[pick]
        h = np.full(len(pick), np.uint64((seed + int(P5) + m) & 0xFFFFFFFFFFFFFFFF))
        done = 0
        while m - done >= 8:
            h ^= _rot(u64[at + done] * P2, 31) * P1
            h = _rot(h, 27) * P1 + P4
            done += 8
        if m - done >= 4:
            h ^= u32[at + done].astype(np.uint64) * P1
            h = _rot(h, 23) * P2 + P3
            done += 4
        while done < m:
            h ^= pad[at + done].astype(np.uint64) * P5
            h = _rot(h, 11) * P1
            done += 1
        h ^= h >> np.uint64(33)
        h *= P2
        h ^= h >> np.uint64(29)
        h *= P3
        out[pick] = h ^ (h >> np.uint64(32))
    for i in order[cut[32] :].tolist():
        out[i] = xxhash.xxh64_intdigest(raw[start[i] : end[i]], seed)
    return out


def fingerprints_of(col: pa.Array, width: int, seed: int = 42) -> np.ndarray:
    """A majority fingerprint of every text: 64 bits over its word shingles, repeats counted."""
    raw, at = text_bytes(col)
    low, at = raw.tobytes(), at.tolist()
    texts = [b" ".join(low[a:b].lower().split()) for a, b in itertools.pairwise(at)]
    joined = b" ".join(texts) + b" "
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    begin = np.concatenate(([0], np.cumsum(sizes + 1)[:-1])) if len(texts) else np.zeros(0, np.int64)
    gaps = np.flatnonzero(np.frombuffer(joined, np.uint8) == 32)
    word_end = gaps[np.concatenate(([True], np.diff(gaps) > 1)) & (gaps > 0)] if len(gaps) else gaps
    word_start = np.concatenate(([0], gaps[:-1] + 1))[np.isin(gaps, word_end)] if len(word_end) else word_end
    first = np.searchsorted(word_start, np.append(begin, len(joined)))
    words = np.diff(first)
    grams = np.where(words == 0, 0, np.maximum(words - width + 1, 1))
    total = int(grams.sum())
    out = np.zeros(len(texts), np.uint64)
    if not total:
        return out
    doc = np.repeat(np.arange(len(texts)), grams)
    lead = np.concatenate(([0], np.cumsum(grams)[:-1]))
    inner = np.arange(total) - lead[doc]
    a = first[doc] + inner
    b = np.minimum(a + width, first[doc + 1]) - 1
    h = xxh64_spans(joined, word_start[a], word_end[b], seed)
    runs = np.flatnonzero(inner % 255 == 0)  # byte counters hold 255 at most
    counts = np.empty((len(runs), 8, 8), np.uint8)
    for j in range(8):
        counts[:, j, :] = np.add.reduceat((h >> np.uint64(j)) & _LANE, runs).astype("<u8").view(np.uint8).reshape(-1, 8)
    owner = doc[runs]
    heads = np.flatnonzero(np.concatenate(([True], np.diff(owner) > 0)))
    per_doc = np.add.reduceat(counts.astype(np.int64), heads, axis=0)
    major = per_doc * 2 > grams[owner[heads]][:, None, None]
    bits = np.zeros(len(heads), np.uint64)
    for j in range(8):
        for byte in range(8):
            bits |= major[:, j, byte].astype(np.uint64) << np.uint64(8 * byte + j)
    out[owner[heads]] = bits
    return out


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, fp)``; null or wordless text: 0."""

    def make():
        def step(part):
            fp = fingerprints_of(part.column("text"), width).view(np.int64)
            return batch(["doc_id", "fp"], [part.column("doc_id"), pa.array(fp)])

        return step

    return arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "doc_id long, fp long")


def _near(a: np.ndarray, b: np.ndarray, key: np.ndarray) -> np.ndarray:
    """Whether links a-b are to be made under ``key``: near, and met here first.

    A link lies under several variants; it counts where the differing bit is the blanked
    one, or under wildcard 0 if the segment is equal, and under segment 0 if both allow it.
    """
    x = a ^ b
    ok = np.bitwise_count(x) <= RADIUS
    seg, wild = (key >> 5) & 1, key & 31
    low, high = x & np.uint64(0xFFFFFFFF), x >> np.uint64(32)
    here = np.where(seg == 0, low, high)
    return ok & ((here != 0) | (wild == 0)) & ((seg == 0) | (np.bitwise_count(low) > 1))


def _forest(fp: np.ndarray, node: np.ndarray, key: np.int64, deep: bool) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links of one bucket: breadth-first, each reached member leaves the rest."""
    us, vs = [], []
    if deep and len(fp) > DIRECT:
        return _by_neighbours(fp, node)
    left = np.arange(len(fp))
    while len(left) > 1:
        todo, left = [left[0]], left[1:]
        while todo and len(left):
            s = todo.pop()
            near = (np.bitwise_count(fp[left] ^ fp[s]) <= RADIUS) if deep else _near(fp[left], fp[s], key)
            if near.any():
                hit = left[near]
                us.append(np.full(len(hit), node[s]))
                vs.append(node[hit])
                todo += hit.tolist()
                left = left[~near]
    none = np.zeros(0, np.int64)
    return (np.concatenate(us), np.concatenate(vs)) if us else (none, none)


def _by_neighbours(fp: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links of a dense bucket in time linear in its size: look up all masks over its free bits."""
    order = np.argsort(fp)
    fp, node = fp[order], node[order]
    varied = int(np.bitwise_or.reduce(fp ^ fp[0]))
    free = [np.uint64(1 << i) for i in range(64) if varied >> i & 1]
    us, vs = [], []
    for k in range(1, RADIUS + 1):
        for masks in itertools.combinations(free, k):
            to = fp ^ np.bitwise_or.reduce(np.array(masks, np.uint64))
            at = np.minimum(np.searchsorted(fp, to), len(fp) - 1)
            hit = (fp[at] == to) & (to > fp)
            us.append(node[hit])
            vs.append(node[at[hit]])
    return np.concatenate(us), np.concatenate(vs)


def _links(deep: bool):
    """mapInArrow over rows sorted by (key, fp): links, and what belongs to buckets too large to hold."""
    names = ["over", "u", "v", "key"]

    def solve(key, fp, node):
        """All groups of the arrays are whole and of DIRECT members at most (or ``deep``)."""
        head = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        size = np.diff(np.append(head, len(key)))
        us, vs = [], []
        small = np.repeat((size > 1) & (size <= 16), size)
        for d in range(1, 16):
            ok = small[d:] & (key[d:] == key[:-d])
            at = np.flatnonzero(ok)
            if not len(at):
                break
            a, b = fp[at], fp[at + d]
            keep = (np.bitwise_count(a ^ b) <= RADIUS) if deep else _near(a, b, key[at])
            us.append(node[at[keep]])
            vs.append(node[at[keep] + d])
        for h, s in zip(head[size > 16].tolist(), size[size > 16].tolist(), strict=True):
            u, v = _forest(fp[h : h + s], node[h : h + s], key[h], deep)
            us.append(u)
            vs.append(v)
        if not us:
            return None
        u, v = np.concatenate(us), np.concatenate(vs)
        return batch(names, [pa.array(np.zeros(len(u), bool)), pa.array(u), pa.array(v), pa.array(np.zeros(len(u), np.int64))])

    def over(key, fp, node):
        return batch(names, [pa.array(np.ones(len(fp), bool)), pa.array(fp.view(np.int64)), pa.array(node), pa.array(key)])

    def run(batches):
        key = np.zeros(0, np.int64)
        fp, node = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        hot = None
        for part in batches:
            if not part.num_rows:
                continue
            key = np.concatenate((key, part.column("key").to_numpy()))
            fp = np.concatenate((fp, part.column("fp").to_numpy().view(np.uint64)))
            node = np.concatenate((node, part.column("node").to_numpy()))
            if hot is not None:
                n = int(np.searchsorted(key, hot, "right"))
                if n:
                    yield over(key[:n], fp[:n], node[:n])
                    key, fp, node = key[n:], fp[n:], node[n:]
                hot = hot if not len(key) else None
            while len(key):
                tail = int(np.searchsorted(key, key[-1]))
                head = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
                size = np.diff(np.append(head, len(key)))
                large = head[size > DIRECT] if not deep else head[:0]
                if len(large):
                    h = int(large[0])
                    n = int(size[np.searchsorted(head, h)])
                    if h and (out := solve(key[:h], fp[:h], node[:h])) is not None:
                        yield out
                    hot = key[h] if h + n == len(key) else None
                    yield over(key[h : h + n], fp[h : h + n], node[h : h + n])
                    key, fp, node = key[h + n :], fp[h + n :], node[h + n :]
                    continue
                if tail:
                    if (out := solve(key[:tail], fp[:tail], node[:tail])) is not None:
                        yield out
                    key, fp, node = key[tail:], fp[tail:], node[tail:]
                break
        if len(key) and (out := solve(key, fp, node)) is not None:
            yield out

    return run


#: A key holds 32 segment bits, the segment (1 bit) and the wildcard (5 bits).
_VARIANTS = """transform(sequence(0, 63), j ->
  (((shiftrightunsigned(fp, 32 * (j div 32)) & 4294967295L) & ~shiftleft(1L, cast(j % 32 as int))) * 64L) + j)"""

#: Under a first key, the other segment's half (1 bit) and wildcard (4 bits) and its 16 bits.
_DEEPER = """transform(sequence(0, 31), m -> xxhash64(key,
  m, (shiftrightunsigned(fp, 32 * (1 - (shiftright(key, 5) & 1)) + 16 * (m div 16)) & 65535L) & ~shiftleft(1L, cast(m % 16 as int))))"""


def link_table(reps: DataFrame) -> DataFrame:
    """``reps(fp, node)``, fp distinct -> ``(u, v)``: links that join whatever is near, directly or not."""
    keyed = reps.select("node", "fp", F.explode(F.expr(_VARIANTS)).alias("key"))

    def meet(df, deep):
        rows = df.repartition("key").sortWithinPartitions("key", "fp").select("key", "fp", "node")
        return rows.mapInArrow(_links(deep), "over boolean, u long, v long, key long")

    first = stage_table(meet(keyed, False), "simhash-met")
    links = first.where("not over").select("u", "v")
    hot = first.where("over").select(F.col("u").alias("fp"), F.col("v").alias("node"), "key")
    deep = hot.select("node", "fp", F.explode(F.expr(_DEEPER)).alias("key"))
    return links.union(meet(deep, True).select("u", "v"))


def near_duplicates(docs: DataFrame, width: int = 3) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, fp, component_id)``, one row per input row.

    Fingerprints link at ``RADIUS`` or fewer differing bits; the component is the least doc_id
    reachable.  Copies share one fingerprint and enter the index once.  Empty texts have
    fingerprint 0 and link like any other.  Repeated doc_ids give repeated rows; a null
    doc_id gets the component of its fingerprint (null if it alone has it).
    """
    fps = stage_table(fingerprints(docs, width), "simhash-fp")
    reps = fps.groupBy("fp").agg(F.min("doc_id").alias("node")).where("node is not null")
    comps = connected_components(link_table(reps))
    named = reps.join(comps, "node", "left").select("fp", F.coalesce("component", "node").alias("component_id"))
    return fps.join(named, "fp", "left").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, width: int = 3, max_broadcast: int = 1_000_000) -> DataFrame:
    """One document of each component, that of the least doc_id; all columns stay.

    Of repeated rows of one doc_id one stays.  Rows without a doc_id stay, as none can be named.
    """
    found = near_duplicates(docs, width)
    gone = stage_table(found.where("doc_id <> component_id").select(F.col("doc_id").alias("_gone")).distinct(), "near-duplicates")
    gone, _ = small_side(gone, max_broadcast)
    kept = docs.join(gone, docs["doc_id"] == gone["_gone"], "left_anti")
    again = stage_table(found.where("doc_id = component_id").groupBy("doc_id").count().where("count > 1").select(F.col("doc_id").alias("_again")), "repeated-ids")
    if not again.take(1):
        return kept
    again, _ = small_side(again, max_broadcast)
    match = kept["doc_id"] == again["_again"]
    return kept.join(again, match, "left_anti").union(kept.join(again, match, "left_semi").dropDuplicates(["doc_id"]))
