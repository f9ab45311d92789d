"""Web archives: records in gzip members, sorted capture runs, and their k-way merge.

Every writing task leaves archive files in the shared folder and, for each, a run of captures
sorted by URL key and time.  The runs are dealt by key range; each range merges its k
runs with a loser tree, so partitions in order are one global capture index.  Records are
read back at the offsets that the index gives.
"""

from __future__ import annotations

import base64
import datetime
import hashlib
import re
import uuid
import zlib
from collections import OrderedDict
from collections.abc import Iterable, Iterator
from urllib.parse import quote, urlsplit

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, chunks, new_folder, small_side, stage_table

#: An archive is closed beyond so many bytes.
ARCHIVE_BYTES = 64 << 20
#: Smaller payloads are always stored.
LEAST_REVISIT = 1000
MAX_BROADCAST = 1_000_000
#: Captures that one task merges, about.
RANGE_CAPTURES = 50_000
#: Without a time column a capture's time is this, plus its page id in seconds.
EPOCH = datetime.datetime(2020, 1, 1, tzinfo=datetime.timezone.utc)
_OPEN_FILES = 16
_SAFE_URL = "!#$%&'()*+,/:;=?@[]~-._"


def url_key(url: str | None) -> str:
    """Sort key: host labels reversed, then path and query, lower case, without scheme and default port."""
    try:
        u = urlsplit((url or "").strip().lower())
        host, port = u.hostname or "", u.port
    except ValueError:
        return (url or "").strip().lower()
    labels = ",".join(reversed(host.split(".")))
    port = "" if port in (None, 80, 443) else f":{port}"
    return f"{labels}{port}){u.path or '/'}{'?' + u.query if u.query else ''}"


class LoserTree:
    """Merge of k sorted iterators: each inner node keeps the loser of its match, so the next item costs log k."""

    def __init__(self, runs: list[Iterable[tuple]]):
        self.runs = [iter(r) for r in runs]
        self.head = [next(r, None) for r in self.runs]
        k = len(self.runs)
        self.tree = [-1] * max(1, k)
        for leaf in range(k - 1, -1, -1):
            self._climb(leaf)

    def _before(self, a: int, b: int) -> bool:
        x, y = self.head[a], self.head[b]
        return y is None or (x is not None and (x, a) < (y, b))

    def _climb(self, leaf: int) -> None:
        k, winner = len(self.runs), leaf
        node = (leaf + k) // 2
        while node:
            held = self.tree[node]
            if held < 0:  # the other side of the first round is still to come
                self.tree[node] = winner
                return
            if self._before(held, winner):
                self.tree[node], winner = winner, held
            node //= 2
        self.tree[0] = winner

    def __iter__(self) -> Iterator[tuple]:
        while self.runs:
            w = self.tree[0]
            if self.head[w] is None:
                return
            yield self.head[w]
            self.head[w] = next(self.runs[w], None)
            self._climb(w)


def _digest(payload: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _record(kind: str, headers: list[tuple[str, str]], block: bytes) -> bytes:
    head = "".join(f"{k}: {v}\r\n" for k, v in [("WARC-Type", kind), *headers, ("Content-Length", str(len(block)))])
    z = zlib.compressobj(1, zlib.DEFLATED, 31)
    return z.compress(b"WARC/1.1\r\n" + head.encode() + b"\r\n" + block + b"\r\n\r\n") + z.flush()


def page_record(page_id: int | None, url: str | None, when: datetime.datetime, payload: bytes, refers_to: int | None) -> bytes:
    """A response with its payload, or a revisit (``refers_to``) that names the response and the payload's digest."""
    name = "" if page_id is None else str(page_id)
    headers = [
        ("WARC-Record-ID", f"<urn:page:{name}>"),
        ("WARC-Target-URI", quote(url, safe=_SAFE_URL) if url else f"urn:page:{name}"),
        ("WARC-Date", when.strftime("%Y-%m-%dT%H:%M:%SZ")),
        ("WARC-Payload-Digest", _digest(payload)),
        ("Content-Type", "application/http;msgtype=response"),
    ]
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    if refers_to is None:
        return _record("response", headers, http + payload)
    headers += [("WARC-Refers-To", f"<urn:page:{refers_to}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
    return _record("revisit", headers, http)


def parse_record(member: bytes) -> tuple[dict[str, str], bytes]:
    """Headers (lower-case names) and block of one gzip member.  Raises ValueError if it is no whole record."""
    try:
        data = zlib.decompress(member, 31)
    except zlib.error as e:
        raise ValueError(f"damaged member: {e}") from e
    head, gap, rest = data.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not gap or not lines[0].startswith("WARC/1."):
        raise ValueError("no record")
    headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    n = int(headers.get("content-length", -1))
    if n < 0 or rest[n:] != b"\r\n\r\n":
        raise ValueError("record is cut")
    return headers, rest[:n]


def _page_number(text: str | None) -> int | None:
    m = re.fullmatch(r"<urn:page:(-?\d+)>", text or "")
    return int(m[1]) if m else None


def page_facts(member: bytes) -> tuple:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to) of a record as it is stored."""
    headers, block = parse_record(member)
    http, _, payload = block.partition(b"\r\n\r\n")
    n = int(re.search(rb"(?im)^content-length: *(\d+)", http)[1])
    stored = headers["warc-payload-digest"]
    kind = headers["warc-type"]
    if kind == "response" and (len(payload) != n or _digest(payload) != stored):
        raise ValueError("payload does not match its digest")
    return _page_number(headers["warc-record-id"]), n, base64.b32decode(stored.removeprefix("sha1:")).hex(), kind, _page_number(headers.get("warc-refers-to"))


def _file_system(path: str) -> tuple[pafs.FileSystem, str]:
    """Executors reach the shared folder by its URI; a path without a scheme is a shared mount."""
    return pafs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", path) if ":" in path else f"file://{path}")


CAPTURES = "run string, key string, time timestamp, page_id long, archive string, offset long, length long"


def _write(folder: str, archive_bytes: int):
    """mapInArrow: pages to archives; yields each archive's captures as a sorted run."""

    def run(batches):
        fs, base = _file_system(folder)
        fs.create_dir(base, recursive=True)
        out, name, at, captures = None, "", 0, []

        def close():
            out.close()
            captures.sort(key=lambda c: (c[0], c[1], -1 if c[2] is None else c[2]))
            cols = list(zip(*captures, strict=True))
            n = len(captures)
            kinds = [pa.string(), pa.timestamp("us", tz="UTC"), pa.int64(), pa.int64(), pa.int64()]
            key, time, page, offset, length = (pa.array(c, k) for c, k in zip(cols, kinds, strict=True))
            return batch(["run", "key", "time", "page_id", "archive", "offset", "length"], [pa.array([name] * n), key, time, page, pa.array([f"{folder}/{name}"] * n), offset, length])

        for part in chunks(batches, "html"):
            for page, url, html, when, refers in zip(*(part.column(c).to_pylist() for c in ("page_id", "url", "html", "time", "refers_to")), strict=True):
                if out is None:
                    # A repeated attempt writes files of its own; only the captures of one attempt count.
                    name = f"{uuid.uuid4().hex}.warc.gz"
                    out, at, captures = fs.open_output_stream(f"{base}/{name}", compression=None), 0, []
                    info = _record("warcinfo", [("WARC-Record-ID", f"<urn:uuid:{uuid.uuid4()}>"), ("WARC-Date", EPOCH.strftime("%Y-%m-%dT%H:%M:%SZ")), ("Content-Type", "application/warc-fields")], b"format: WARC File Format 1.1\r\n")
                    out.write(info)
                    at = len(info)
                when = when if when is not None else EPOCH
                when = when.replace(tzinfo=datetime.timezone.utc) if when.tzinfo is None else when
                member = page_record(page, url, when, (html or "").encode(), refers)
                out.write(member)
                captures.append((url_key(url), when, page, at, len(member)))
                at += len(member)
                if at >= archive_bytes:
                    yield close()
                    out = None
        if out is not None:
            yield close()

    return run


def write_archives(pages: DataFrame, time: str | None = None, folder: str | None = None, archive_bytes: int = ARCHIVE_BYTES, max_broadcast: int = MAX_BROADCAST) -> DataFrame:
    """Write a record for every row of ``pages(page_id, url, html)``; the captures of all archives, in sorted runs.

    Of rows with equal payloads of ``LEAST_REVISIT`` bytes or more, those of the largest page_id are
    responses, the others revisits of it.  Null html is an empty payload; a null url is named
    after the page.  ``time``: a timestamp column of ``pages``.
    """
    folder = folder or new_folder(pages.sparkSession, "warc")
    when = F.col(time) if time else F.timestamp_seconds(F.lit(int(EPOCH.timestamp())) + F.coalesce(F.col("page_id").cast("long"), F.lit(0)))
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", when.alias("time"), F.sha1(F.coalesce("html", F.lit("")).cast("binary")).alias("digest"), F.octet_length(F.coalesce("html", F.lit(""))).alias("size"))
    keep = rows.where(F.col("size") >= LEAST_REVISIT).groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1 and keeper is not null").drop("n")
    keep, _ = small_side(stage_table(keep, "repeated-payloads"), max_broadcast)
    refers = F.when((F.col("size") >= LEAST_REVISIT) & ~F.col("page_id").eqNullSafe(F.col("keeper")), F.col("keeper"))
    named = rows.join(keep, "digest", "left").select("page_id", "url", "html", "time", refers.alias("refers_to"))
    return stage_table(named.mapInArrow(_write(folder, archive_bytes), CAPTURES), "captures")


def merge_runs(captures: DataFrame) -> DataFrame:
    """Capture runs -> one index: partitions are ranges of (key, time, page), each merged by a loser tree.

    The page id is part of the range, so a URL that has a third of all captures is dealt out too.
    There are as many ranges as hold about RANGE_CAPTURES captures each, so what a task holds does
    not grow with the input.
    """

    def run(batches):
        runs: dict[str, list[tuple]] = {}
        for part in batches:
            for name, *c in zip(*(part.column(k).to_pylist() for k in ("run", "key", "time", "page_id", "archive", "offset", "length")), strict=True):
                runs.setdefault(name, []).append((c[0], c[1], c[2] is not None, c[2] or 0, *c[3:]))
        for r in runs.values():
            r.sort()  # a shuffle keeps a run's order unless it spills: then this is no more than a look
        out: list[tuple] = []
        names = ["key", "time", "page_id", "archive", "offset", "length"]
        kinds = [pa.string(), pa.timestamp("us", tz="UTC"), pa.int64(), pa.string(), pa.int64(), pa.int64()]

        def flush():
            cols = zip(*((k, t, p if some else None, *rest) for k, t, some, p, *rest in out), strict=True)
            return batch(names, [pa.array(c, kind) for c, kind in zip(cols, kinds, strict=True)])

        for c in LoserTree([runs[k] for k in sorted(runs)]):
            out.append(c)
            if len(out) == 10_000:
                yield flush()
                out = []
        if out:
            yield flush()

    ranges = max(1, -(-captures.count() // RANGE_CAPTURES))
    ranged = captures.repartitionByRange(ranges, "key", "time", "page_id")
    return ranged.select("run", "key", "time", "page_id", "archive", "offset", "length").mapInArrow(run, "key string, time timestamp, page_id long, archive string, offset long, length long")


def read_records(index: DataFrame) -> DataFrame:
    """The stored facts of each indexed record, in the order of the index; a damaged record fails the read."""

    def run(batches):
        files: OrderedDict[str, pa.NativeFile] = OrderedDict()

        def member(archive, offset, length):
            f = files.get(archive)
            if f is None:
                fs, path = _file_system(archive)
                f = files[archive] = fs.open_input_file(path)
                if len(files) > _OPEN_FILES:
                    files.popitem(last=False)[1].close()
            files.move_to_end(archive)
            f.seek(offset)
            return f.read(length)

        for part in batches:
            if not part.num_rows:
                continue
            where = list(zip(*(part.column(c).to_pylist() for c in ("archive", "offset", "length")), strict=True))
            facts: list = [None] * len(where)
            for k in sorted(range(len(where)), key=where.__getitem__):  # disk order within a batch
                facts[k] = page_facts(member(*where[k]))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
            cols = [pa.array(c, k) for c, k in zip(zip(*facts, strict=True), kinds, strict=True)]
            yield batch(["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "key", "time"], [*cols, part.column("key"), part.column("time")])
        for f in files.values():
            f.close()

    return index.mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, key string, time timestamp")


def round_trip(pages: DataFrame, **options) -> DataFrame:
    """Write ``pages`` to archives, merge the capture runs, read all records back: a row for each row."""
    return read_records(merge_runs(write_archives(pages, **options)))
