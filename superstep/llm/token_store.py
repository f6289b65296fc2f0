"""Token ids of documents as wavelet matrix shards.

``write`` range-partitions whole documents by ``doc_id``, encodes each with a
public tokenizer inside the partition, ends each document with ``END_ID`` and
writes the partition's ids as wavelet matrix images (see ``wavelet``).  The
range partitioning samples ids only; text is shuffled once and encoded once.
``read`` decodes the files and returns, for each document, the start in the
global id sequence, the number of ids and a checksum; files carry their
order in their name, so only one total for each file has to be summed up.

Encoding looks up whole pre-tokenizer pieces in a bounded table of pieces that
the tokenizers library has encoded before in this worker, each compared with
the table's bytes (see ``piece_table``).
The byte-level vocabulary treats pieces independently, so the ids are those of
the library's own call on the whole text.  Texts with apostrophes or Latin
signs are cut by the vocabulary's own pattern; a text with a special token's
string, which the pieces would break, or with characters beyond Latin is passed
to the library whole.

Defined results: a null or empty text is the end id alone; null ids come
first; repeated rows are stored each for itself, in no stated order among
equal ids; an empty table gives no files and no rows; other columns are not
stored.
"""

from __future__ import annotations

import re
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import scratch
from . import blobs, wavelet
from .piece_table import IRREGULAR, PieceTable

END_ID = 0
#: Text bytes that one partition should get; its ids fill about one image.
PARTITION_BYTES = 24 << 20
#: Text bytes for each byte of a compressed input file, about.
TEXT_BY_FILE = 2
#: Ids after which a partition starts another image.
IMAGE_TOKENS = 16 << 20
#: Pieces that a worker remembers.
REMEMBERED = 1_200_000
#: Texts, and characters of them, that are cut and looked up at once; a longer text is alone.
AT_ONCE = 512
CHARS_AT_ONCE = 2 << 20

_encoders: dict[str, "PieceEncoder"] = {}


#: Characters whose class the pattern below states: Latin letters and signs, without rare control characters.
_OUTSIDE = re.compile("[^\x00-\x1b\x20-\x84\x86-\u024f]")


#: Pieces that can stand in a row parted by line feeds.
_ROW = re.compile(rb"[^\x00-\x1f\x7f]+")


def _latin_pattern() -> str:
    """The vocabulary's piece pattern for texts of such characters, with the classes spelt out."""
    chars = [chr(k) for k in range(0x250)]
    letters = "".join(c for c in chars if unicodedata.category(c)[0] == "L")
    numbers = "".join(c for c in chars if unicodedata.category(c)[0] == "N")
    return rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{letters}]+| ?[{numbers}]+| ?[^\s{letters}{numbers}]+|\s+(?!\S)|\s+"


def _groups(sizes: list[int]) -> Iterator[tuple[int, int]]:
    first, held = 0, 0
    for k, n in enumerate(sizes):
        if k > first and (k - first == AT_ONCE or held + n > CHARS_AT_ONCE):
            yield first, k
            first, held = k, 0
        held += n
    if sizes:
        yield first, len(sizes)


class PieceEncoder:
    """Ids of texts by a byte-level vocabulary file of the tokenizers library."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.library = Tokenizer.from_file(path)
        self.cut = re.compile(_latin_pattern()).findall
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.pieces: dict[str, bytes] = {}
        size = max(self.library.get_vocab().values()) + 1
        self.kind = "<u2" if size <= 1 << 16 else "<u4"
        self.widths = np.zeros(size, dtype=np.int64)
        for token, k in self.library.get_vocab().items():
            self.widths[k] = len(token)  # the byte-level alphabet has a character for each byte
        self.rows = Tokenizer.from_file(path)
        self.rows.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        printed = [*range(33, 127), *range(161, 173), *range(174, 256)]
        others = [b for b in range(256) if b not in printed]
        self.alphabet = {b: chr(b) for b in printed} | {b: chr(256 + n) for n, b in enumerate(others)} | {10: "\n"}
        self.table = PieceTable(self._new_pieces, self.kind)

    @classmethod
    def of(cls, path: str) -> "PieceEncoder":
        if path not in _encoders:
            _encoders[path] = cls(path)
        return _encoders[path]

    def _encode_pieces(self, pieces: list[bytes]) -> list[np.ndarray]:
        """Ids of pieces that hold no white space but spaces: in rows, thousands in one call of the library."""
        out: list[np.ndarray] = []
        for first in range(0, len(pieces), 8192):
            part = pieces[first : first + 8192]
            row = b"\n".join(part)
            # the vocabulary's alphabet has a character for each byte; a line feed stays and parts the pieces
            text = row.replace(b" ", b"\x80").decode("latin-1").replace("\x80", "\u0120") if row.isascii() else row.decode("latin-1").translate(self.alphabet)
            ids = np.array(self.rows.encode_batch_fast([text], add_special_tokens=False)[0].ids, dtype=self.kind)
            ends = np.cumsum([len(p) for p in part])
            reached = np.cumsum(self.widths[ids])
            upto = np.searchsorted(reached, ends)
            if reached[-1] != ends[-1] or (reached[upto] != ends).any():
                raise RuntimeError("the vocabulary does not treat pieces independently")
            out += np.split(ids, upto[:-1] + 1)
        return out

    def _new_pieces(self, pieces: list[bytes]) -> list[np.ndarray]:
        odd = [k for k, p in enumerate(pieces) if not _ROW.fullmatch(p)]
        if not odd:
            return self._encode_pieces(pieces)
        skip = set(odd)
        rest = [k for k in range(len(pieces)) if k not in skip]
        out: list[np.ndarray | None] = [None] * len(pieces)
        for k, ids in zip(rest, self._encode_pieces([pieces[k] for k in rest])):
            out[k] = ids
        for k, found in zip(odd, self.library.encode_batch_fast([pieces[k].decode() for k in odd], add_special_tokens=False)):
            out[k] = np.array(found.ids, dtype=self.kind)
        return out

    def _by_dictionary(self, texts: list[str]) -> list[bytes]:
        """Texts with Latin characters that the table's cutting does not cover."""
        cut = [self.cut(t) for t in texts]
        wanted = set().union(*cut)
        new = wanted.difference(self.pieces)
        if len(self.pieces) + len(new) > REMEMBERED:
            self.pieces.clear()
            new = wanted
        new = list(new)
        for piece, ids in zip(new, self._new_pieces([p.encode() for p in new])):
            self.pieces[piece] = ids.tobytes()
        get = self.pieces.__getitem__
        return [b"".join(map(get, pieces)) for pieces in cut]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian ids of each text, 16 bits each if the vocabulary fits (see ``kind``), else 32."""
        out: list[bytes | None] = [None] * len(texts)
        for first, last in _groups([len(t) for t in texts]):
            regular, latin = [], []
            for k, text in enumerate(texts[first:last], first):
                if any(s in text for s in self.special):
                    out[k] = self._whole(text)
                elif not text:
                    out[k] = b""
                elif not IRREGULAR.search(text):
                    regular.append(k)
                elif not _OUTSIDE.search(text):
                    latin.append(k)
                else:
                    out[k] = self._whole(text)
            if regular:
                for k, ids in zip(regular, self.table.encode([texts[k].encode() for k in regular])):
                    out[k] = ids.tobytes()
            if latin:
                for k, ids in zip(latin, self._by_dictionary([texts[k] for k in latin])):
                    out[k] = ids
        return out

    def _whole(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, self.kind).tobytes()


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    from superstep import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _encode_partition(vocab: str | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = PieceEncoder.of(vocab or vocabulary())
        end = np.array([END_ID], encoder.kind).tobytes()
        docs, lengths, parts, held = [], [], [], 0

        def image() -> pa.RecordBatch:
            ids = np.frombuffer(b"".join(parts), encoder.kind)
            return pa.RecordBatch.from_arrays([pa.array([wavelet.build(ids, docs, np.array(lengths))], pa.binary())], ["image"])

        for batch in batches:
            texts = [t or "" for t in batch.column("text").to_pylist()]
            for doc, raw in zip(batch.column("doc_id").to_pylist(), encoder.encode(texts)):
                docs.append(doc)
                parts += (raw, end)
                lengths.append(len(raw) // len(end) + 1)
                held += lengths[-1]
                if held >= IMAGE_TOKENS:
                    yield image()
                    docs, lengths, parts, held = [], [], [], 0
        if docs:
            yield image()

    return run


def _size(docs: DataFrame) -> int:
    """About the bytes of the texts: from Catalyst's statistics of files, else measured.

    Only the number of partitions depends on it.
    """
    leaves = docs._jdf.queryExecution().analyzed().collectLeaves()
    known = sum(int(leaves.apply(k).stats().sizeInBytes()) for k in range(leaves.size()))
    if known < docs.sparkSession._jsparkSession.sessionState().conf().defaultSizeInBytes():
        return TEXT_BY_FILE * known
    return int(docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0)


def write(docs: DataFrame, path: str, vocab: str | None = None) -> None:
    """Write ``docs`` (doc_id, text) under ``path``; ``vocab`` is a vocabulary file, the public one by default."""
    parts = max(1, -(-_size(docs) // PARTITION_BYTES))
    ranged = docs.select("doc_id", "text").repartitionByRange(parts, F.col("doc_id").asc_nulls_first())
    ordered = ranged.sortWithinPartitions(F.col("doc_id").asc_nulls_first())
    blobs.write(ordered.mapInArrow(_encode_partition(vocab), "image binary"), "image", path)


def _decode_file(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for file_no, content in zip(batch.column("file_no").to_pylist(), batch.column("content")):
            before = 0
            content = content.as_py()
            for shard in wavelet.images(content):
                ids = shard.decode().astype("<u4")
                ends = np.cumsum(shard.lengths, dtype=np.int64)
                starts = ends - shard.lengths.astype(np.int64)
                view = memoryview(ids).cast("B")
                sums = [zlib.crc32(view[4 * a : 4 * b]) for a, b in zip(starts.tolist(), ends.tolist())]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([file_no] * shard.docs, pa.int32()),
                        pa.array(shard.doc_ids, pa.int64()),
                        pa.array(starts + before, pa.int64()),
                        pa.array(ends - starts, pa.int64()),
                        pa.array(sums, pa.int64()),
                    ],
                    ["file_no", "doc_id", "start_in_file", "n_tokens", "ids_crc32"],
                )
                before += shard.n


def read(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document under ``path``."""
    files = blobs.read(spark, path)
    rows = scratch.materialize(
        files.mapInArrow(_decode_file, "file_no int, doc_id long, start_in_file long, n_tokens long, ids_crc32 long"), "token-rows"
    )
    # one row for each file of PARTITION_BYTES of text: few enough for one ordered sum
    totals = rows.groupBy("file_no").agg(F.sum("n_tokens").alias("ids"))
    before = totals.select(
        F.col("file_no").alias("_file"),
        F.coalesce(F.sum("ids").over(Window.orderBy("file_no").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"),
    )
    return rows.join(before, rows.file_no == before._file).select(
        "doc_id", (F.col("_before") + F.col("start_in_file")).alias("start"), "n_tokens", "ids_crc32"
    )


def store(docs: DataFrame, vocab: str | None = None) -> DataFrame:
    """Write ``docs`` to the shared folder and read them back."""
    spark = docs.sparkSession
    path = scratch.fresh(spark, "wavelet")
    write(docs, path, vocab)
    return read(spark, path)
