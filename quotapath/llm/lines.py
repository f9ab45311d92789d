"""Line deduplication with two Bloom filters and exact confirmation of suspects.

One pass builds filters of line keys seen by one and by two documents.  Only keys that the
second filter suspects are shuffled, as 128-bit digests with map-side counts; those that
reach ``min_docs`` documents are confirmed.  A full filter costs speed, never exactness.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bloom
from .common import arrow_map, batch, stage_table

#: 2^26 bits are 8 MB, sent to every executor.
BITS = 1 << 26
#: Confirmed keys up to this many (16 bytes each) are broadcast; beyond it they are joined by document.
MAX_BROADCAST = 1_000_000

_WHITE = b" \t\n\x0b\x0c\r"


def keys_of(text: str | None) -> tuple[list[str], list[bytes]]:
    """Lines of a text and the key digest of each (b"" for an empty key)."""
    lines = (text or "").split("\n")
    out = []
    for line in lines:
        key = line.encode().strip(_WHITE)
        out.append(xxhash.xxh3_128_digest(key.lower()) if key else b"")
    return lines, out


def _words(digests: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)


def _per_doc(part: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """(row, digest) of every distinct key of every document of the chunk."""
    rows, found = [], []
    for i, text in enumerate(part.column("text").to_pylist()):
        own = set(keys_of(text)[1])
        own.discard(b"")
        found.extend(own)
        rows.extend([i] * len(own))
    return np.array(rows, np.int64), _words(found)


def seen_twice(docs: DataFrame, bits: int = BITS) -> bytes:
    def run(batches):
        from .common import chunks

        seen = bloom.SeenTwice(bits)
        some = False
        for part in chunks(batches, "text"):
            _, h = _per_doc(part)
            if len(h):
                some = True
                seen.add(h[:, 0].view(np.uint64))
        if some:
            yield seen.rows()

    return bloom.gather(docs.select("text").mapInArrow(run, "block int, once binary, twice binary"), bits)


def common_keys(docs: DataFrame, min_docs: int, bits: int = BITS) -> DataFrame:
    """``(k1, k2, n_docs, first_id)`` of the keys in ``min_docs`` documents or more; each row is a document."""
    if min_docs < 2:
        raise ValueError("min_docs is 2 or more")
    spark = docs.sparkSession
    flt = spark.sparkContext.broadcast(seen_twice(docs, bits))

    def make():
        bits_of = np.frombuffer(flt.value, np.uint8)

        def step(part):
            rows, h = _per_doc(part)
            keep = bloom.hit(bits_of, h[:, 0].view(np.uint64), bits) if len(h) else np.zeros(0, bool)
            if not keep.any():
                return None
            ids = part.column("doc_id").take(pa.array(rows[keep]))
            return batch(["k1", "k2", "doc_id"], [pa.array(h[keep, 0]), pa.array(h[keep, 1]), ids])

        return step

    suspects = arrow_map(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), make, "k1 long, k2 long, doc_id long")
    return suspects.groupBy("k1", "k2").agg(F.count("*").alias("n_docs"), F.min("doc_id").alias("first_id")).where(F.col("n_docs") >= min_docs)


def _rewrite(keep_first: bool, names: list[str], digest: bool, lookup):
    """Chunk -> chunk without the lines of confirmed keys.  ``lookup(part)``: per row, key -> first document."""

    def step(part):
        ids = part.column("doc_id").to_pylist()
        texts, counts, dropped = [], [], []
        for doc, text, known in zip(ids, part.column("text").to_pylist(), lookup(part), strict=True):
            lines, keys = keys_of(text)
            kept = []
            for line, key in zip(lines, keys, strict=True):
                first = known.get(key, known) if key else known
                if first is known:
                    kept.append(line)
                elif keep_first and first == doc:
                    kept.append(line)
                    known = {**known}
                    known[key] = None  # later ones in the same document go
            texts.append(None if text is None else "\n".join(kept))
            counts.append(len(lines))
            dropped.append(len(lines) - len(kept))
        more = [pa.array(counts, pa.int64()), pa.array(dropped, pa.int64())]
        if digest:
            shas = [hashlib.sha256((t or "").encode()).hexdigest() for t in texts]
            return batch(["doc_id", "n_lines", "n_dropped", "kept_sha256"], [part.column("doc_id"), *more, pa.array(shas)])
        cols = [pa.array(texts, pa.string()) if n == "text" else part.column(n) for n in names]
        return batch([*names, "n_lines", "n_dropped"], cols + more)

    return step


def drop_common_lines(docs: DataFrame, min_docs: int = 10, keep_first: bool = False, digest: bool = False, bits: int = BITS, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """Documents without the lines whose key is in ``min_docs`` documents or more.

    A key is the line without white space at its ends, A-Z lower-cased; empty keys always stay.
    ``keep_first`` keeps the first such line of the document with the least id.  All columns
    stay, ``n_lines`` and ``n_dropped`` are added; ``digest``: only doc_id, those counts and
    the SHA-256 of what is kept.  A null text stays null and counts as one empty line; repeated
    rows count as documents of their own.
    """
    spark = docs.sparkSession
    found = stage_table(common_keys(docs, min_docs, bits), "line-keys")
    names = ["doc_id", "text"] if digest else docs.columns
    docs = docs.withColumn("doc_id", F.col("doc_id").cast("long")).select(*names)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    schema = "doc_id long, n_lines long, n_dropped long, kept_sha256 string" if digest else f"{fields}, n_lines long, n_dropped long"

    if found.count() <= max_broadcast:
        got = found.toArrow()
        pair = np.stack([got.column(c).to_numpy() for c in ("k1", "k2")], axis=1).astype(np.int64) if got.num_rows else np.zeros((0, 2), np.int64)
        keys = pair.tobytes()
        known = spark.sparkContext.broadcast({keys[i * 16 : i * 16 + 16]: f for i, f in enumerate(got.column("first_id").to_pylist())})

        def make():
            all_keys = known.value
            return _rewrite(keep_first, names, digest, lambda part: [all_keys] * part.num_rows)

        return arrow_map(docs, make, schema)

    # Too many keys for every executor: each document gets its own ones.
    def make_keys():
        def step(part):
            rows, h = _per_doc(part)
            return batch(["k1", "k2", "_doc"], [pa.array(h[:, 0]), pa.array(h[:, 1]), part.column("doc_id").take(pa.array(rows))]) if len(rows) else None

        return step

    per_key = arrow_map(docs.select("doc_id", "text"), make_keys, "k1 long, k2 long, _doc long").distinct()
    own = per_key.join(found, ["k1", "k2"]).groupBy("_doc").agg(F.collect_list(F.struct("k1", "k2", "first_id")).alias("_keys"))
    both = docs.join(own, F.col("doc_id").eqNullSafe(F.col("_doc")), "left").drop("_doc")

    def lookup(part):
        for own in part.column("_keys").to_pylist():
            yield {np.array([k["k1"], k["k2"]], np.int64).tobytes(): k["first_id"] for k in own or ()}

    return arrow_map(both, lambda: _rewrite(keep_first, names, digest, lookup), schema)
