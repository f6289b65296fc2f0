"""Media columns: interleaved documents and content-addressed payloads.

A *sequence* is the ordered content of one HTML document: structs of position,
kind (``text`` or ``media``), text, media digest and caption.  ``parse`` makes
them from HTML: text between tags becomes text items, ``img``/``audio``/
``video``/``source`` elements become media references, and the caption of a
``figure`` (else the ``alt`` or ``title`` attribute) is kept on each media item
of the figure.  ``resolve`` joins the references to the payload store on their
digest and returns every sequence whole and in order, text items included, so
that positions and captions stay with their payload's facts.  ``outline``
replaces texts by their length and hash, where sequences need not carry them
through the join's shuffle.

Payloads are stored once for each row that carries them, in a Parquet column,
as plain grey images of ``WIDTH`` samples to a line (binary PGM): a header and
the bytes themselves, 8 bits to a sample, so nothing is lost.  Features are
computed from the bytes read back.  Only facts about payloads are shuffled,
never payloads; one digest may be very common, and the join is left to Spark,
which may split it.

``columns`` lays each document out as a page (``page_of``): its first line as a
paragraph, a figure that refers to the payload with the number of bytes as
caption, and every further line as a paragraph.

Defined results: a null text is an empty payload (one line of zero samples) on
a page without text; equal texts have equal facts; a text of any length is one
payload; an unknown or malformed reference stays in its sequence with null
facts; repeated rows and references are kept, each in its place; an empty table
gives an empty result; other columns of the documents are ignored.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import scratch

WIDTH = 64
#: Facts of a payload.
FACTS = {"payload_bytes": "long", "tail_crc32": "long", "media_bytes": "long", "media_sha256": "string", "feature": "string"}
ITEM = "struct<position:int,kind:string,text:string,digest:string,caption:string>"
_REFERENCE = re.compile(r"media:sha256/([0-9a-f]{64})")
_MEDIA = {"img", "audio", "video", "source"}
_SILENT = {"script", "style", "template"}


class _Interleave(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.items: list[dict] = []
        self.text: list[str] = []
        self.figures: list[list] = []  # [first item, caption parts or None]
        self.silent = 0
        self.in_caption = 0

    def flush(self):
        text = re.sub(r"\s+", " ", "".join(self.text)).strip()
        self.text.clear()
        if text:
            self.items.append({"kind": "text", "text": text, "digest": None, "caption": None})

    def handle_starttag(self, tag, attrs):
        if tag in _SILENT:
            self.silent += 1
        elif tag == "figure":
            self.flush()
            self.figures.append([len(self.items), []])
        elif tag == "figcaption":
            self.flush()
            self.in_caption += 1
        elif tag in _MEDIA:
            self.flush()
            given = dict(attrs)
            found = _REFERENCE.fullmatch(given.get("src") or "")
            if given.get("src") is not None or tag != "source":
                self.items.append({"kind": "media", "text": None, "digest": found[1] if found else None, "caption": given.get("alt") or given.get("title")})
        elif tag in ("p", "div", "li", "h1", "h2", "h3", "h4", "h5", "h6", "br", "tr", "td", "article", "section"):
            self.flush()

    def handle_endtag(self, tag):
        if tag in _SILENT:
            self.silent = max(0, self.silent - 1)
        elif tag == "figcaption":
            self.in_caption = max(0, self.in_caption - 1)
        elif tag == "figure" and self.figures:
            self.flush()
            first, caption = self.figures.pop()
            said = re.sub(r"\s+", " ", "".join(caption)).strip()
            for item in self.items[first:]:
                if said and item["kind"] == "media":
                    item["caption"] = said
        elif tag in ("p", "div", "li", "h1", "h2", "h3", "h4", "h5", "h6", "tr", "td", "article", "section"):
            self.flush()

    def handle_data(self, data):
        if self.silent:
            return
        if self.in_caption and self.figures:
            self.figures[-1][1].append(data)
        else:
            self.text.append(data)


def interleave(html: str | None) -> list[dict]:
    parser = _Interleave()
    parser.feed(html or "")
    parser.close()
    parser.flush()
    return [{"position": k, **item} for k, item in enumerate(parser.items)]


def parse(docs: DataFrame, key: str = "doc_id", html: str = "html") -> DataFrame:
    """``key`` and ``items``, the sequence of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("position", pa.int32()), ("kind", pa.string()), ("text", pa.string()), ("digest", pa.string()), ("caption", pa.string())]))
        for batch in batches:
            items = [interleave(h) for h in batch.column(html).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(key), pa.array(items, kind)], [key, "items"])

    schema = f"`{key}` {docs.schema[key].dataType.simpleString()}, items array<{ITEM}>"
    return docs.select(key, html).mapInArrow(run, schema)


def payload_of(text: str | None) -> tuple[bytes, int]:
    """UTF-8 bytes filled with zeros to a positive multiple of WIDTH, and their number before that."""
    raw = (text or "").encode()
    return raw + bytes(-len(raw) % WIDTH if raw else WIDTH), len(raw)


def encode_image(payload: bytes) -> bytes:
    return b"P5\n%d %d\n255\n" % (WIDTH, len(payload) // WIDTH) + payload


def decode_image(image: bytes) -> bytes:
    magic, size, depth, payload = image.split(b"\n", 3)
    width, height = map(int, size.split())
    if magic != b"P5" or depth != b"255" or width * height != len(payload):
        raise ValueError("not an 8-bit grey image")
    return payload


def feature(payload: bytes) -> str:
    """Mean, deviation and a 63-bit gradient signature of the column means, as text."""
    samples = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    totals = samples.sum(axis=0, dtype=np.int64)
    n = samples.size
    total = int(totals.sum())
    squares = int(np.square(samples, dtype=np.uint16).sum(dtype=np.int64))
    variance = max(0, squares * n - total * total) / (n * n)
    bits = "".join("1" if b else "0" for b in totals[1:] > totals[:-1])
    return f"mean={total / n:.6f};std={variance**0.5:.6f};grad={int(bits, 2):016x}"


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ids = batch.column("doc_id").to_pylist()
        texts = batch.column("text")
        for first in range(0, len(ids), 256):
            out = []
            for text in texts.slice(first, 256).to_pylist():
                payload, n = payload_of(text)
                out.append((hashlib.sha256(payload).hexdigest(), n, encode_image(payload)))
            digest, size, image = zip(*out)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids[first : first + 256], pa.int64()), pa.array(digest), pa.array(size, pa.int64()), pa.array(image, pa.binary())],
                ["doc_id", "digest", "n_bytes", "image"],
            )


def store(docs: DataFrame, path: str) -> None:
    """Write the payload store of ``docs`` (doc_id, text) under ``path``."""
    rows = docs.select("doc_id", "text").mapInArrow(_store, "doc_id long, digest string, n_bytes long, image binary")
    rows.write.option("compression", "zstd").parquet(path)


def _facts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for image in batch.column("image"):
            stored = image.as_py()
            payload = decode_image(stored)
            rows.append((hashlib.sha256(payload).hexdigest(), len(payload), zlib.crc32(payload[-WIDTH:]), len(stored), hashlib.sha256(stored).hexdigest(), feature(payload)))
        cols = list(zip(*rows)) or [()] * 6
        kinds = (pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["payload_sha256", *FACTS])


def facts(stored: DataFrame) -> DataFrame:
    """One row for each digest: sizes, checksums and the feature, from the stored bytes."""
    rows = stored.select("image").mapInArrow(_facts, "payload_sha256 string, " + ", ".join(f"{c} {t}" for c, t in FACTS.items()))
    return rows.groupBy("payload_sha256").agg(*[F.first(c).alias(c) for c in FACTS])


def digest_of(text: Column) -> Column:
    """Digest of the text's payload, the bytes filled with zeros."""
    size = F.octet_length(text)
    fill = F.when(size == 0, F.lit(WIDTH)).otherwise(F.pmod(-size, F.lit(WIDTH)))
    return F.sha2(F.concat(F.encode(text, "UTF-8"), F.unhex(F.repeat(F.lit("00"), fill))), 256)


def page_of(text: Column) -> Column:
    """HTML page of a text that is stored as media: first line, figure, further lines."""
    whole = F.coalesce(text, F.lit(""))
    escaped = F.replace(F.replace(F.replace(whole, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
    first = F.substring_index(escaped, "\n", 1)
    rest = F.replace(F.substr(escaped, F.length(first) + 2), F.lit("\n"), F.lit("</p><p>"))
    figure = F.concat(F.lit('<figure><img src="media:sha256/'), digest_of(whole), F.lit('"><figcaption>'), F.octet_length(whole).cast("string"), F.lit("</figcaption></figure>"))
    return F.concat(F.lit("<p>"), first, F.lit("</p>"), figure, F.lit("<p>"), rest, F.lit("</p>"))


def outline(sequences: DataFrame) -> DataFrame:
    """``sequences`` whose text items have ``chars`` and ``text_hash`` instead of their text."""
    items = F.transform(
        "items",
        lambda i: F.struct(
            i["position"].alias("position"),
            i["kind"].alias("kind"),
            F.length(i["text"]).alias("chars"),
            F.when(i["text"].isNotNull(), F.xxhash64(i["text"])).alias("text_hash"),
            i["digest"].alias("digest"),
            i["caption"].alias("caption"),
        ),
    )
    return sequences.withColumn("items", items)


def resolve(sequences: DataFrame, payloads: DataFrame) -> DataFrame:
    """``sequences`` with ``payload`` in every item: the facts of the payload it refers to, null for text.

    ``payloads`` has one row for each ``payload_sha256``.  The order and number of items are kept.
    """
    numbered = scratch.materialize(sequences.withColumn("_row", F.monotonically_increasing_id()), "sequences")
    known = [c for c in payloads.columns if c != "payload_sha256"]
    refs = numbered.select("_row", F.explode("items").alias("_item")).where("_item.digest IS NOT NULL")
    refs = refs.select("_row", F.col("_item.position").alias("position"), F.col("_item.digest").alias("payload_sha256"))
    met = refs.join(payloads, "payload_sha256").groupBy("_row").agg(
        F.map_from_entries(F.collect_list(F.struct("position", F.struct("payload_sha256", *known).alias("payload")))).alias("_met")
    )
    fields = numbered.schema["items"].dataType.elementType.names
    resolved = F.transform("items", lambda i: F.struct(*[i[f].alias(f) for f in fields], F.col("_met")[i["position"]].alias("payload")))
    return numbered.join(met, "_row", "left").withColumn("items", resolved).drop("_row", "_met")


def columns(docs: DataFrame) -> DataFrame:
    """Store each text of ``docs`` as media and return the facts of every document's payload, through its page."""
    spark = docs.sparkSession
    path = scratch.fresh(spark, "media")
    store(docs, path)
    stored = spark.read.schema("doc_id long, digest string, n_bytes long, image binary").parquet(path)
    pages = docs.select(F.col("doc_id").cast("long"), page_of(F.col("text")).alias("html"))
    # a table of its own, so that the join may split a payload that very many documents carry
    resolved = resolve(outline(parse(pages)), scratch.materialize(facts(stored), "facts"))
    items = resolved.select("doc_id", F.size("items").cast("long").alias("n_items"), F.explode("items").alias("item")).where("item.kind = 'media'")
    return items.select(
        "doc_id",
        F.col("item.caption").cast("long").alias("n_bytes"),
        "item.payload.payload_sha256",
        *[f"item.payload.{c}" for c in FACTS],
        F.col("item.position").alias("position"),
        "n_items",
    )
