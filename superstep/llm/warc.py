"""WARC archives of pages with a two-level capture index.

``write_archives`` stores one WARC/1.1 record for each page.  Among records of
equal payload (by SHA-1) of at least ``min_bytes``, the one with the largest
``page_id`` is a ``response``; the others are ``revisit`` records that name it.
Each record is one zstd frame, so a reader can fetch any record by its offset.
Frames are gathered to bundles of about ``BUNDLE_BYTES``, and every
``BUNDLES`` bundles another file begins, so that no archive grows with the
data.  Spark's text sink ends each bundle with a line feed; a skippable frame
header in front of that byte makes the file a valid sequence of zstd frames.

``read_archives`` reads the files back, record by record, with each record's
offset and length.  ``build_index`` sorts captures by reversed-host URL key and
page into compressed blocks (level two) and keeps the first capture of every
block in a sparse directory (level one), both in files of a bounded number of
blocks.  ``CaptureIndex`` answers lookups in one such file: a binary search in
the directory, one block, one range read.  ``lookup`` does so for any number of
captures at once: a binary search among the first captures of the index files
(at most ``INDEX_FILES``, sent to every executor) leads to the file, one in its
directory to the block, and the spans found there are cut from the archives.

Payload groups of a single page need no marks; marks of the others are joined
to the pages as a broadcast where there are at most ``BROADCAST_GROUPS``, and
by a shuffle beyond, which Spark may split if one digest is very common.

Defined results: a null html is an empty payload; with ``min_bytes`` 0 all
empty payloads are one group; rows that repeat the largest page_id of a group
are all responses; null page_ids sort below all others, and a group of only
such rows is all responses; null URLs are stored as an empty target URI; a URL
key beyond ``KEY_CHARS`` ends in a hash of the whole; a very long html is a
bundle of its own; repeated rows are captures each for itself; other columns
are ignored; an empty table gives no archives and no rows.
"""

from __future__ import annotations

import base64
import bisect
import hashlib
import json
import struct
import zlib
from collections.abc import Callable, Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import scratch
from . import blobs

#: Captures in a block of the index.
BLOCK_LINES = 3000
#: Captures in one index file, unless that makes too many files.
FILE_LINES = 16 * BLOCK_LINES
INDEX_FILES = 50_000
#: Compressed bytes of a bundle of records, and bundles in one archive.
BUNDLE_BYTES = 4 << 20
BUNDLES = 8
BROADCAST_GROUPS = 200_000
#: Longest URL key.
KEY_CHARS = 256
CAPTURE_DATE = "1970-01-01T00:00:00Z"
#: Fixed values of the zstd frame format: a skippable frame of one byte.
SKIPPABLE = 0x184D2A50
SKIP_ONE = struct.pack("<II", SKIPPABLE, 1)

_RECORD = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, file string, offset long, length long"


def base32_sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def url_key(url: str | None) -> str:
    """Sort key with the host's labels reversed: ``http://b.a.org:80/x`` is ``org,a,b)/x``."""
    text = url or ""
    scheme, found, rest = text.partition("://")
    if not found:
        rest = scheme
    cut = min([k for k in (rest.find(c) for c in "/?#") if k >= 0], default=len(rest))
    host, tail = rest[:cut].rpartition("@")[2].lower(), rest[cut:]
    name, colon, port = host.partition(":")
    if colon and port not in ("80", "443", ""):
        tail = f":{port}{tail}"
    key = ",".join(reversed(name.split("."))) + ")" + (tail or "/")
    key = key.replace("\n", "%0A").replace("\t", "%09")
    return key if len(key) <= KEY_CHARS else key[: KEY_CHARS - 64] + hashlib.sha256(key.encode()).hexdigest()


def capture_order(key: str, page: int | None) -> tuple:
    """The order of captures in the index: by key, then by page, null below all."""
    return key, page is not None, page or 0


def classify(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """page_id, url, html, digest (hex) and, where several rows have the payload, the response's page_id."""
    html = F.coalesce("html", F.lit(""))
    rows = pages.select("page_id", "url", html.alias("html"), F.sha1(F.encode(html, "UTF-8")).alias("digest"))
    groups = (
        pages.select("page_id", F.sha1(F.encode(html, "UTF-8")).alias("digest"), F.octet_length(html).alias("size"))
        .where(F.col("size") >= min_bytes)
        .groupBy("digest")
        .agg(F.max("page_id").alias("response_id"), F.count(F.lit(1)).alias("rows"))
        .where("rows > 1")
    )
    marks = scratch.materialize(groups.select("digest", "response_id"), "groups")
    if marks.count() <= BROADCAST_GROUPS:
        marks = F.broadcast(marks)
    return rows.join(marks, "digest", "left")


def _records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Bundles of frames, one record to a frame."""
    pack = zstandard.ZstdCompressor(level=3, write_content_size=True)
    frames, held = [], 0

    def bundle() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([b"".join(frames) + SKIP_ONE], pa.binary())], ["bundle"])

    for batch in batches:
        for page, url, html, response in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "html", "response_id"))):
            payload = html.encode()
            digest = base32_sha1(payload)
            revisit = response is not None and page != response
            uri = "".join(c if " " < c < "\x7f" else "".join(f"%{b:02X}" for b in c.encode()) for c in url or "")
            http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
            block = http if revisit else http + payload
            head = [
                "WARC/1.1",
                f"WARC-Type: {'revisit' if revisit else 'response'}",
                f"WARC-Record-ID: <urn:capture:{'' if page is None else page}>",
                f"WARC-Date: {CAPTURE_DATE}",
                f"WARC-Target-URI: {uri}",
                f"WARC-Source-URL: {json.dumps(url)}",
                f"WARC-Payload-Digest: sha1:{digest}",
                "Content-Type: application/http;msgtype=response",
                f"Content-Length: {len(block)}",
            ]
            if revisit:
                head[2:2] = [
                    "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest",
                    f"WARC-Refers-To: <urn:capture:{response}>",
                ]
            frames.append(pack.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"))
            held += len(frames[-1])
            if held >= BUNDLE_BYTES:
                yield bundle()
                frames, held = [], 0
    if frames:
        yield bundle()


def write_archives(pages: DataFrame, path: str, min_bytes: int = 0) -> None:
    rows = classify(pages, min_bytes).select("page_id", "url", "html", "response_id")
    blobs.write(rows.mapInArrow(_records, "bundle binary"), "bundle", path, BUNDLES)


def parse_record(raw: bytes) -> dict:
    """Fields of an uncompressed WARC record, with its payload (empty for a revisit)."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    sent = next(int(x[16:]) for x in http.split(b"\r\n") if x.startswith(b"Content-Length: "))
    ident = lambda name: (lambda v: int(v) if v else None)(fields[name][len("<urn:capture:") : -1]) if name in fields else None
    return {
        "version": lines[0],
        "record_type": fields["WARC-Type"],
        "page_id": ident("WARC-Record-ID"),
        "url": json.loads(fields["WARC-Source-URL"]),
        "payload": payload,
        "payload_bytes": sent,
        "payload_digest": fields["WARC-Payload-Digest"].removeprefix("sha1:"),
        "refers_to": ident("WARC-Refers-To"),
    }


def records(content: bytes) -> Iterator[tuple[int, int, bytes]]:
    """Offset, length and uncompressed bytes of each record of an archive."""
    at = 0
    while at < len(content):
        magic, size = struct.unpack_from("<II", content, at)
        if magic == SKIPPABLE:
            at += 8 + size
            continue
        d = zstandard.ZstdDecompressor().decompressobj()
        parts, pos = [], at
        while not d.eof:
            parts.append(d.decompress(content[pos : pos + (1 << 16)]))
            pos += 1 << 16
        end = min(pos, len(content)) - len(d.unused_data)
        yield at, end - at, b"".join(parts)
        at = end


def _arrow(ddl: str) -> pa.Schema:
    kinds = {"long": pa.int64(), "string": pa.string(), "int": pa.int32()}
    return pa.schema([(name, kinds[kind]) for name, kind in (f.split(" ") for f in ddl.split(", "))])


def _measured(raw: bytes) -> dict:
    """A record's facts; of a response's payload as it is, not as the header has it."""
    r = parse_record(raw)
    payload = r.pop("payload")
    if r["record_type"] == "response":
        r |= {"payload_bytes": len(payload), "payload_digest": base32_sha1(payload)}
    return r


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = _arrow(_RECORD)
    for batch in batches:
        for file, content in zip(batch.column("file").to_pylist(), batch.column("content")):
            rows = [_measured(raw) | {"file": file, "offset": offset, "length": length} for offset, length, raw in records(content.as_py())]
            yield pa.RecordBatch.from_pylist(rows, schema=schema)


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    return blobs.read(spark, path).select("file", "content").mapInArrow(_read, _RECORD)


def _key_column(url: Column) -> Column:
    @F.pandas_udf("string")
    def key(s):
        return s.map(url_key)

    return key(url)


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted captures into one image: block after block, a directory at the end."""
    pack = zstandard.ZstdCompressor(level=3)
    lines, body, directory = [], [], []
    at = 0

    def close():
        nonlocal at
        raw = pack.compress("\n".join(line for _, line in lines).encode())
        directory.append([*lines[0][0], at, len(raw), len(lines)])
        body.append(raw)
        at += len(raw)
        lines.clear()

    for batch in batches:
        for row in batch.to_pylist():
            key = row.pop("key")
            lines.append(((key, row["page_id"]), key + "\t" + json.dumps(row, separators=(",", ":"))))
            if len(lines) == BLOCK_LINES:
                close()
    if lines:
        close()
    if directory:
        end = zlib.compress(json.dumps(directory).encode())
        image = struct.pack("<4sQQ", b"CIX1", at, len(end)) + b"".join(body) + end
        yield pa.RecordBatch.from_arrays([pa.array([image], pa.binary())], ["image"])


def build_index(captures: DataFrame, path: str, parts: int | None = None) -> None:
    """Write the index of ``captures`` (rows of ``read_archives``) under ``path``."""
    keyed = captures.withColumn("key", _key_column(F.coalesce("url", F.lit(""))))
    keyed = scratch.materialize(keyed, "captures")
    parts = parts or min(INDEX_FILES, max(1, -(-keyed.count() // FILE_LINES)))
    order = [F.col("key"), F.col("page_id").asc_nulls_first(), F.col("file"), F.col("offset")]
    ranged = keyed.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    blobs.write(ranged.mapInArrow(_blocks, "image binary"), "image", path)


class CaptureIndex:
    """Lookups in one index file and the archives it points to.

    ``read(file, offset, length)`` fetches a range; only the directory, one or
    a few blocks and the records themselves are fetched.
    """

    HEAD = struct.Struct("<4sQQ")

    def __init__(self, file: str, read: Callable[[str, int, int], bytes]):
        self.file, self.read, self.fetched = file, read, 0
        magic, body, directory = self.HEAD.unpack(self._get(file, 0, self.HEAD.size))
        if magic != b"CIX1":
            raise ValueError("not a capture index")
        self.directory = json.loads(zlib.decompress(self._get(file, self.HEAD.size + body, directory)))
        self.first = [capture_order(key, page) for key, page, *_ in self.directory]
        self._held: tuple[int, list] = (-1, [])

    def _get(self, file: str, offset: int, length: int) -> bytes:
        self.fetched += length
        return self.read(file, offset, length)

    def block(self, k: int) -> list[tuple[str, dict]]:
        """The captures of a block; the block last asked for is remembered."""
        if self._held[0] != k:
            *_, at, size, _ = self.directory[k]
            text = zstandard.ZstdDecompressor().decompress(self._get(self.file, self.HEAD.size + at, size)).decode()
            self._held = k, [(key, json.loads(rest)) for key, _, rest in (line.partition("\t") for line in text.split("\n"))]
        return self._held[1]

    def _from(self, least: tuple, most: tuple) -> Iterator[tuple[str, dict]]:
        """Captures of the blocks that may hold any from ``least`` to ``most``."""
        k = max(0, bisect.bisect_left(self.first, least) - 1)
        while k < len(self.first) and self.first[k] <= most:
            yield from self.block(k)
            k += 1

    def captures(self, url: str | None) -> list[dict]:
        """All captures of a URL."""
        key = url_key(url)
        return [row for other, row in self._from((key,), (key, True, float("inf"))) if other == key and row["url"] == url]

    def of_page(self, key: str, page: int | None) -> list[dict]:
        """The captures of one page (several if its row was repeated) under a URL key."""
        want = capture_order(key, page)
        return [row for other, row in self._from(want, want) if other == key and row["page_id"] == page]

    def record(self, capture: dict) -> dict:
        raw = self._get(capture["file"], capture["offset"], capture["length"])
        return parse_record(zstandard.ZstdDecompressor().decompressobj().decompress(raw))


def _first_captures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for file, content in zip(batch.column("file").to_pylist(), batch.column("content")):
            data = content.as_py()
            key, page, *_ = CaptureIndex(file, lambda _, a, n, data=data: data[a : a + n]).directory[0]
            yield pa.RecordBatch.from_pylist([{"file": file, "key": key, "page_id": page}], schema=_arrow("file string, key string, page_id long"))


def _route(firsts):
    """Each wanted capture with the index files that may hold it: one, unless a file begins with just this capture."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, files = firsts.value
        for batch in batches:
            rows = []
            for page, url in zip(batch.column("page_id").to_pylist(), batch.column("url").to_pylist()):
                key = url_key(url)
                want = capture_order(key, page)
                for k in range(max(0, bisect.bisect_left(order, want) - 1), bisect.bisect_right(order, want)):
                    rows.append({"file": files[k], "key": key, "page_id": page})
            yield pa.RecordBatch.from_pylist(rows, schema=_arrow("file string, key string, page_id long"))

    return run


_FOUND = "url_key string, page_id long, file string, offset long, length long"


def _search(wanted: pa.Table, index: pa.Table) -> pa.Table:
    """Captures wanted of one index file: a binary search in its directory for each, in the order of the file."""
    rows = []
    for content in index.column("content"):
        data = content.as_py()
        one = CaptureIndex("", lambda _, a, n: data[a : a + n])
        pairs = zip(wanted.column("key").to_pylist(), wanted.column("page_id").to_pylist())
        for key, page in sorted(pairs, key=lambda x: capture_order(*x)):
            rows += [{"url_key": key, "page_id": page, **{c: r[c] for c in ("file", "offset", "length")}} for r in one.of_page(key, page)]
    return pa.Table.from_pylist(rows, schema=_arrow(_FOUND))


def _fetch(found: pa.Table, archive: pa.Table) -> pa.Table:
    """Records of one archive, each read from its own span of bytes alone."""
    rows = []
    for content in archive.column("content"):
        data = memoryview(content.as_buffer())
        for r in found.to_pylist():
            raw = zstandard.ZstdDecompressor().decompressobj().decompress(data[r["offset"] : r["offset"] + r["length"]])
            rows.append(_measured(raw) | r)
    return pa.Table.from_pylist(rows, schema=_arrow(_RECORD + ", url_key string"))


def lookup(wanted: DataFrame, index: str, archives: str) -> DataFrame:
    """The records of ``wanted`` (page_id, url) by the index under ``index`` of the archives under ``archives``.

    Rows wanted twice are looked up once; a capture that is not there gives no row.
    """
    spark = wanted.sparkSession
    files = blobs.read(spark, index).select("file", "content")
    firsts = files.mapInArrow(_first_captures, "file string, key string, page_id long").collect()  # at most INDEX_FILES short rows
    order = sorted((capture_order(r.key, r.page_id), r.file) for r in firsts)
    sent = spark.sparkContext.broadcast(([o for o, _ in order], [f for _, f in order]))
    pages = wanted.select("page_id", "url").distinct()
    routed = pages.mapInArrow(_route(sent), "file string, key string, page_id long")
    # about one file for each task, whatever the session's number of partitions
    dealt = lambda df, n: df.repartition(n, "file").groupBy("file")
    n = max(1, len(order))
    found = dealt(routed, n).cogroup(dealt(files, n)).applyInArrow(_search, _FOUND)
    stored = blobs.read(spark, archives).select("file", "content")
    n = max(1, stored.select("file").count())
    return dealt(found, n).cogroup(dealt(stored, n)).applyInArrow(_fetch, _RECORD + ", url_key string")


def archive(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Archives and index of ``pages`` in the shared folder; every page, looked up in the index and read back."""
    spark = pages.sparkSession
    at = scratch.fresh(spark, "warc")
    write_archives(pages, f"{at}/archives", min_bytes)
    build_index(read_archives(spark, f"{at}/archives"), f"{at}/index")
    return lookup(pages, f"{at}/index", f"{at}/archives")
