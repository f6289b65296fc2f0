import os

from superstep.llm import blobs, warc

PAGES = [
    (1, "http://b.a.org/x", "<p>one</p>"), (2, "http://b.a.org/x", "<p>one</p>"), (3, None, None), (4, "", ""),
    (5, "https://a.org:8080/é?q=1\n2", "<p>é😀</p>\r\n\r\nWARC/1.1\r\n\r\n"), (6, "http://z.com", "x" * 300_000), (7, "mailto:x", "<p>one</p>"),
    (8, "http://long.org/" + "y" * 5000, "z"),
]


def expected(pages, least=0):
    top = {}
    for i, _, h in pages:
        top[h or ""] = max(i, top.get(h or "", i))
    out = {}
    for i, _, h in pages:
        raw = (h or "").encode()
        again = len(raw) >= least and top[h or ""] != i
        out[i] = (len(raw), warc.base32_sha1(raw), "revisit" if again else "response", top[h or ""] if again else None)
    return out


def frame(spark, rows):
    return spark.createDataFrame([(*r, "junk") for r in rows], "page_id long, url string, html string, file string")


def test_pages_come_back(spark):
    for least in (0, 5, 100):
        rows = warc.archive(frame(spark, PAGES), least).collect()
        assert {r.page_id: (r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in rows} == expected(PAGES, least)
        assert {r.page_id: r.url for r in rows} == {i: u for i, u, _ in PAGES}


def test_empty_table(spark):
    assert warc.archive(frame(spark, [])).collect() == []


def test_repeated_rows(spark):
    rows = warc.archive(frame(spark, PAGES[:2] * 2)).collect()
    assert sorted((r.page_id, r.record_type) for r in rows) == [(1, "revisit")] * 2 + [(2, "response")] * 2


def test_lookup_reads_ranges_only(spark, tmp_path):
    many = [(i, f"http://h{i % 50}.org/{i}", f"<p>{i}</p>" * 400) for i in range(7000)]
    warc.write_archives(frame(spark, many), f"file://{tmp_path}/a")
    warc.build_index(warc.read_archives(spark, f"file://{tmp_path}/a"), f"file://{tmp_path}/i", parts=1)
    name = next(f for f in os.listdir(tmp_path / "i") if f.startswith("part-"))
    parts = {True: blobs.ranges(spark, f"file://{tmp_path}/i"), False: blobs.ranges(spark, f"file://{tmp_path}/a")}
    index = warc.CaptureIndex(name, lambda file, offset, length: parts[file == name](file, offset, length))
    assert len(index.directory) == 3 and index.first == sorted(index.first)
    for k in (0, 49, 3456, 6999):
        (found,) = index.captures(many[k][1])
        assert index.record(found)["payload"].decode() == many[k][2]
        assert index.of_page(warc.url_key(many[k][1]), many[k][0]) == [found]
    assert index.captures("http://h1.org/none") == [] and index.of_page(warc.url_key(many[0][1]), 1) == []
    assert index.fetched < os.path.getsize(tmp_path / "i" / name) * 9


def test_lookup_over_many_files(spark, tmp_path):
    """One URL fills several index files; a page of it is found in one of them."""
    many = [(i, "http://hot.org/" if i % 3 else f"http://h{i}.org/", f"<p>{i % 7}</p>") for i in range(900)] + [(5, "http://hot.org/", "<p>5</p>")] * 40 + [(None, None, None)]
    warc.write_archives(frame(spark, many), f"file://{tmp_path}/a")
    warc.build_index(warc.read_archives(spark, f"file://{tmp_path}/a"), f"file://{tmp_path}/i", parts=12)
    assert len([f for f in os.listdir(tmp_path / "i") if f.startswith("part-")]) > 6
    some = [many[k] for k in (4, 5, 6, 899, -1)] + [(7, "http://none.org/", "")]
    rows = warc.lookup(frame(spark, some), f"file://{tmp_path}/i", f"file://{tmp_path}/a").collect()
    assert sorted((str(r.page_id), r.url) for r in rows) == sorted([("4", "http://hot.org/"), *[("5", "http://hot.org/")] * 41, ("6", "http://h6.org/"), ("899", "http://hot.org/"), ("None", None)])


def test_archives_are_bounded(spark, tmp_path, monkeypatch):
    import random

    monkeypatch.setattr(warc, "BUNDLES", 2)
    rng = random.Random(3)
    many = [(i, f"http://h{i}.org/", "".join(rng.choices("abcdefghijklmnopqrstuvwxyz <>/", k=1_000_000))) for i in range(40)]
    warc.write_archives(frame(spark, many).coalesce(1), f"file://{tmp_path}/a")
    sizes = [os.path.getsize(tmp_path / "a" / f) for f in os.listdir(tmp_path / "a") if f.startswith("part-")]
    assert len(sizes) > 2 and max(sizes) < 2 * (warc.BUNDLE_BYTES + 1_100_000)
    read = warc.read_archives(spark, f"file://{tmp_path}/a").collect()
    assert {r.page_id: r.payload_digest for r in read} == {i: warc.base32_sha1(h.encode()) for i, _, h in many}


def test_groups_too_many_to_send_are_joined_by_a_shuffle(spark, monkeypatch):
    monkeypatch.setattr(warc, "BROADCAST_GROUPS", 0)
    rows = warc.archive(frame(spark, PAGES)).collect()
    assert {r.page_id: (r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in rows} == expected(PAGES)


def test_archives_are_frames(spark, tmp_path):
    import zstandard

    warc.write_archives(frame(spark, PAGES), f"file://{tmp_path}/a")
    text = b""
    for r in blobs.read(spark, f"file://{tmp_path}/a").collect():
        text += zstandard.ZstdDecompressor().stream_reader(bytes(r.content), read_across_frames=True).read()
    assert text.count(b"WARC/1.1\r\nWARC-Type: ") == len(PAGES)


def test_url_keys():
    assert warc.url_key("http://u@B.a.org:80/x?y") == "org,a,b)/x?y"
    long = warc.url_key("http://a.org/" + "x" * 900)
    assert len(long) == warc.KEY_CHARS and long != warc.url_key("http://a.org/" + "x" * 901) and long.startswith("org,a)/xxx")
    assert warc.url_key("https://a.org:8080") == "org,a):8080" and warc.url_key(None) == ")/"
