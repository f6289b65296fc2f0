"""Line deduplication through keep bitmaps.

A line's key is the line without ASCII spaces at both ends, A-Z lower-cased.
Keys are hashed; the hashes, with document and position but without text, are
range-partitioned and sorted by hash, document and position.  One streaming
pass over that order finds each key's first occurrence and the number of its
documents; a key that fills several ranges (the ranges are cut at documents
too) is stitched from one partial row for each range.  What comes back is a
compressed bitmap for each document that loses lines: 64-bit words of dropped
positions, all other words being zero.  ``apply`` brings the bitmaps to the
texts: as a broadcast where their measured size is at most
``BROADCAST_BYTES``, so that no text is shuffled at all; beyond that by a
shuffle into partitions of about ``PARTITION_BYTES`` of text.

Policies: ``drop_common`` removes every line whose key is found in at least
``min_docs`` documents; ``keep_first`` keeps only the first line of each key.

All of it is DataFrame functions.  Two different keys share a 64-bit hash with
a probability of the square of their number by 2^65.

Defined results: a null or empty text is one empty line; keys of no code point
are never dropped; rows that agree in doc_id and text count as one document
and get the same bitmap, also where doc_id is null; of equal lines the first is
the one of the smallest doc_id (null below all), text hash and position; an
empty table gives an empty result; other columns pass through, save those named
in ``RESULT``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import scratch

MIN_DOCS = 10
_SPACE = " \t\n\x0b\x0c\r"
#: Rows of one range of the sorted hashes.
RANGE_ROWS = 1_000_000
#: Bitmaps that are sent to every executor; more of them are joined by a shuffle.
BROADCAST_BYTES = 32 << 20
#: Text bytes of one partition of that shuffle.
PARTITION_BYTES = 16 << 20
#: Bytes of a bitmap's row besides its words.
_ROW_BYTES = 64
RESULT = ("n_lines", "n_dropped", "n_first", "kept_text")


def _text() -> Column:
    return F.coalesce(F.col("text"), F.lit(""))


def lower_ascii_bytes(c: Column) -> Column:
    """A string that is equal for two texts just when their A-Z-lower-cased bytes are.

    The bytes are read as Latin-1 and lower-cased.  Besides A-Z this moves the
    lead bytes of two-byte characters onto other lead bytes, which keeps texts
    apart: the number of continuation bytes that follow tells which it was.
    """
    return F.lower(F.decode(F.encode(c, "UTF-8"), "ISO-8859-1"))


def line_keys(text: Column) -> Column:
    """Hash of each line's key; null for a line without a code point in its key."""
    return F.transform(
        F.split(lower_ascii_bytes(text), "\n", -1),
        lambda line: F.when(F.trim(line, F.lit(_SPACE)) != "", F.xxhash64(F.trim(line, F.lit(_SPACE)))),
    )


def _lines(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, position and key hash of every line with a key."""
    cut = docs.select("doc_id", F.xxhash64(_text()).alias("text_hash"), F.posexplode(line_keys(_text())).alias("position", "key"))
    return scratch.materialize(cut.where(F.col("key").isNotNull()), "lines")


def _streamed(lines: DataFrame) -> DataFrame:
    """key, its number of documents and its first occurrence."""
    ranges = max(1, -(-lines.count() // RANGE_ROWS), lines.sparkSession.sparkContext.defaultParallelism)
    order = ["key", "doc_id", "text_hash"]
    ranged = lines.repartitionByRange(ranges, *order).sortWithinPartitions(*order, "position")
    # the ranges already keep a document's lines of one key together: no exchange here
    per_doc = ranged.groupBy(*order).agg(F.min("position").alias("position"))
    return per_doc.groupBy("key").agg(F.count(F.lit(1)).alias("docs"), F.min(F.struct("doc_id", "text_hash", "position")).alias("first"))


def _bitmaps(dropped: DataFrame) -> DataFrame:
    """``dropped``: words of each document's dropped positions; ``firsts``: how many of them are first occurrences."""
    words = dropped.groupBy("doc_id", "text_hash", (F.col("position") / 64).cast("int").alias("word")).agg(
        F.bit_or(F.expr("shiftleft(1L, position % 64)")).alias("bits"), F.sum(F.col("is_first").cast("long")).alias("firsts")
    )
    return words.groupBy("doc_id", "text_hash").agg(F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("dropped"), F.sum("firsts").alias("firsts"))


def _is_first() -> Column:
    same = [F.col(c).eqNullSafe(F.col(f"first.{c}")) for c in ("doc_id", "text_hash", "position")]
    return same[0] & same[1] & same[2]


def drop_common(docs: DataFrame, min_docs: int = MIN_DOCS) -> DataFrame:
    """Bitmaps (doc_id, text_hash, dropped, firsts) of all lines whose key ``min_docs`` documents have."""
    lines = _lines(docs)
    # a table of its own, so that the join below is free to split a very common key or to broadcast few
    common = scratch.materialize(_streamed(lines).where(F.col("docs") >= min_docs).select("key", "first"), "common")
    found = lines.join(common, "key").select("doc_id", "text_hash", "position", _is_first().alias("is_first"))
    return scratch.materialize(_bitmaps(found), "bitmaps")


def keep_first(docs: DataFrame) -> DataFrame:
    """Bitmaps of all lines but the first of each key, in the order of doc_id, text hash and position."""
    lines = _lines(docs)
    firsts = _streamed(lines).select("key", "first")
    later = lines.join(firsts, "key").where(~_is_first())
    return scratch.materialize(_bitmaps(later.select("doc_id", "text_hash", "position", F.lit(False).alias("is_first"))), "bitmaps")


def apply(docs: DataFrame, bitmaps: DataFrame, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """``docs`` with ``n_lines``, ``n_dropped``, ``n_first`` (how many of those are their key's first) and ``kept_text``."""
    marks = bitmaps.select(
        F.col("doc_id").alias("_doc"),
        F.col("text_hash").alias("_hash"),
        # words by index, so that each line looks its bit up at once
        F.expr(
            "aggregate(dropped, cast(array() as array<bigint>), (a, x) -> concat(a, array_repeat(0L, x.word - size(a)), array(x.bits)))"
        ).alias("_words"),
        F.col("firsts").alias("_firsts"),
    )
    carried = [c for c in docs.columns if c not in RESULT]
    keyed = docs.select(*carried)
    size = bitmaps.agg(F.sum(F.lit(_ROW_BYTES) + 8 * F.element_at("dropped", -1)["word"])).first()[0] or 0
    if size <= broadcast_bytes:
        marks = F.broadcast(marks)
    else:
        text = keyed.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        parts = max(docs.sparkSession.sparkContext.defaultParallelism, -(-text // PARTITION_BYTES))
        # equal pairs may be very many, but those are copies of one text; a document's id and text spread the rest
        keyed = keyed.withColumn("_text_hash", F.xxhash64(_text())).repartition(parts, "doc_id", "_text_hash")
        marks = marks.repartition(parts, "_doc", "_hash").hint("shuffle_hash")
    text_hash = F.col("_text_hash") if "_text_hash" in keyed.columns else F.xxhash64(_text())
    joined = keyed.join(marks, F.col("doc_id").eqNullSafe(F.col("_doc")) & (text_hash == F.col("_hash")), "left")
    lines = F.split(_text(), "\n", -1)
    kept = F.expr(
        r"filter(split(coalesce(text, ''), '\n', -1), (l, i) -> coalesce(shiftright(get(_words, i div 64), i % 64) & 1L, 0L) = 0L)"
    )
    return joined.select(
        *carried,
        F.size(lines).cast("long").alias("n_lines"),
        F.when(F.col("_words").isNull(), F.lit(0)).otherwise(F.aggregate("_words", F.lit(0), lambda a, x: a + F.bit_count(x))).cast("long").alias("n_dropped"),
        F.coalesce("_firsts", F.lit(0)).cast("long").alias("n_first"),
        F.when(F.col("_words").isNull(), _text()).otherwise(F.array_join(kept, "\n")).alias("kept_text"),
    )


ORACLE_SQL = rf"""
WITH l AS (
  SELECT doc_id, generate_subscripts(ls, 1) AS p, unnest(ls) AS line
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents)),
k AS (
  SELECT *, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
common AS (SELECT key FROM k WHERE key <> '' GROUP BY key HAVING count(DISTINCT doc_id) >= {MIN_DOCS}),
o AS (SELECT *, row_number() OVER (PARTITION BY key ORDER BY doc_id, p) AS nth FROM k)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE key IN (FROM common))::BIGINT AS n_dropped,
       count(*) FILTER (WHERE nth = 1 AND key IN (FROM common))::BIGINT AS n_first,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY p) FILTER (WHERE key NOT IN (FROM common)), '')) AS kept_sha256
FROM o GROUP BY doc_id"""
