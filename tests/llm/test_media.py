import hashlib
import math
import zlib

from superstep.llm import media

TEXTS = [
    "", None, "a", "a" * 64, "a" * 65, "é😀" * 9, "x\x00", "x", "word " * 90_000, "a", "\nsecond\n\n third  line \n", "<p>&lt;b & c</p>\n<figure>\n<script>",
    "\n" * 200, "first\r\nsecond\x00", "a" + "\n line" * 3000,
]


def reference(text):
    """Facts of a text, told without the module: bytes, zeros behind them, a header of three lines before them."""
    raw = (text or "").encode()
    filled = raw
    while not filled or len(filled) % 64:
        filled += b"\0"
    image = b"P5\n64 " + str(len(filled) // 64).encode() + b"\n255\n" + filled
    mean = sum(filled) / len(filled)
    spread = math.sqrt(sum(b * b for b in filled) / len(filled) - mean * mean)
    totals = [sum(filled[k::64]) for k in range(64)]
    bits = "".join("1" if b > a else "0" for a, b in zip(totals, totals[1:]))
    return len(raw), len(filled), hashlib.sha256(filled).hexdigest(), zlib.crc32(filled[-64:]), len(image), hashlib.sha256(image).hexdigest(), mean, spread, f"{int(bits, 2):016x}"


def test_payloads_round_trip(spark):
    docs = spark.createDataFrame([(k, t, "own") for k, t in enumerate(TEXTS)] + [(2, "a", "own"), (None, "a", "own")], "doc_id long, text string, digest string")
    rows = media.columns(docs).collect()
    assert sorted(str(r.doc_id) for r in rows) == sorted(map(str, [*range(len(TEXTS)), 2, None]))
    for r in rows:
        text = TEXTS[r.doc_id] if r.doc_id is not None else "a"
        *want, mean, spread, grad = reference(text)
        assert [r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32, r.media_bytes, r.media_sha256] == want
        got = dict(x.split("=") for x in r.feature.split(";"))
        assert abs(float(got["mean"]) - mean) < 1e-5 and abs(float(got["std"]) - spread) < 1e-4 and got["grad"] == grad
        lines = [" ".join(x.split()) for x in (text or "").split("\n")]
        assert r.position == (1 if lines[0] else 0) and r.n_items == 1 + sum(map(bool, lines))
    assert media.columns(docs.limit(0)).collect() == []


def test_whole_sequences_come_back_in_order(spark):
    d, e = "ab" * 32, "cd" * 32
    html = f'<p>one</p><img src="media:sha256/{e}"><p>two</p><img src="media:sha256/{d}" alt="x"><img src="media:sha256/{e}"><img src="none">end'
    docs = spark.createDataFrame([(1, html, 5), (1, html, 5), (2, None, 6), (3, "text alone", 7)], "doc_id long, html string, payload int")
    payloads = spark.createDataFrame([(d, 7), (e, 8)], "payload_sha256 string, payload_bytes long")
    sequences = media.parse(docs)
    want = [(0, "one", None), (1, None, 8), (2, "two", None), (3, None, 7), (4, None, 8), (5, None, None), (6, "end", None)]
    rows = media.resolve(sequences, payloads).collect()
    told = {r.doc_id: [(i.position, i.text, i.payload and i.payload.payload_bytes) for i in r["items"]] for r in rows}
    assert len(rows) == 4 and told == {1: want, 2: [], 3: [(0, "text alone", None)]}
    short = media.resolve(media.outline(sequences), payloads).where("doc_id = 1").first()["items"]
    assert [(i.position, i.chars) for i in short] == [(0, 3), (1, None), (2, 3), (3, None), (4, None), (5, None), (6, 3)] and short[3].caption == "x"


def test_image_is_lossless():
    payload = bytes(range(256))
    assert media.decode_image(media.encode_image(payload)) == payload
    assert media.decode_image(media.encode_image(b"\n" * 64)) == b"\n" * 64


def test_sequences_keep_order_and_captions(spark):
    d = "ab" * 32
    html = f'<p>one <b>two</b><script>x()</script></p><figure><img src="media:sha256/{d}"><figcaption>A <i>cap</i></figcaption></figure>tail<img src="x.png" alt="alt">'
    items = media.interleave(html)
    assert [(i["kind"], i["text"], i["digest"], i["caption"]) for i in items] == [
        ("text", "one two", None, None), ("media", None, d, "A cap"), ("text", "tail", None, None), ("media", None, None, "alt"),
    ]
    assert media.interleave(None) == [] and media.interleave("<figure><figure></p>") == []
    docs = spark.createDataFrame([(1, html), (2, None), (1, html)], "doc_id long, html string")
    payloads = spark.createDataFrame([(d, 7)], "payload_sha256 string, payload_bytes long")
    rows = media.resolve(media.parse(docs), payloads).collect()
    found = [(r.doc_id, i.position, i.caption, i.payload and i.payload.payload_bytes) for r in rows for i in r["items"] if i.kind == "media"]
    assert sorted(found) == [(1, 1, "A cap", 7)] * 2 + [(1, 3, "alt", None)] * 2
