import zlib

import numpy as np

from superstep.llm import token_store, wavelet


def test_wavelet_answers_match_the_sequence():
    ids = np.random.default_rng(3).integers(0, 50257, 9000).astype(np.uint32)
    ids[::7] = 11
    shard = wavelet.WaveletShard(wavelet.build(ids, [4, None], np.array([8000, 1000])))
    assert (shard.decode() == ids).all() and shard.doc_ids == [4, None]
    at = np.flatnonzero(ids == 11)
    assert shard.count(11) == len(at) and shard.rank(11, 5000) == (ids[:5000] == 11).sum()
    assert shard.occurrences(11)[:50] == at[:50].tolist() and shard.select(11, len(at) - 1) == at[-1]
    assert [shard.access(i) for i in range(0, 9000, 501)] == ids[::501].tolist()
    assert shard.count(60000) == 0 and shard.count(1 << 20) == 0


def test_empty_sequence():
    shard = wavelet.WaveletShard(wavelet.build(np.zeros(0, np.uint32), [], np.zeros(0)))
    assert shard.n == 0 and len(shard.decode()) == 0 and shard.count(3) == 0


def test_round_trip_with_nulls_long_texts_and_repeats(spark):
    rows = [(5, "the of and"), (2, None), (9, ""), (7, "word " * 60000), (5, "the of and"), (None, "é😀 x\n\n  y<|endoftext|>")]
    docs = spark.createDataFrame([(i, t, "extra") for i, t in rows], "doc_id long, text string, start string")
    found = token_store.store(docs).collect()
    library = token_store.PieceEncoder.of(token_store.vocabulary()).library
    expected, start = [], 0
    for i, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        ids = library.encode(t or "", add_special_tokens=False).ids + [0]
        expected.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert sorted((tuple(r) for r in found), key=lambda r: r[1]) == expected


def test_empty_table(spark):
    assert token_store.store(spark.createDataFrame([], "doc_id long, text string")).collect() == []


def test_pieces_are_the_librarys_own(spark):
    texts = [r.text or "" for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("text").collect()]
    encoder = token_store.PieceEncoder(token_store.vocabulary())
    whole = encoder.library.encode_batch(texts, add_special_tokens=False)
    assert [np.frombuffer(b, encoder.kind).tolist() for b in encoder.encode(texts)] == [e.ids for e in whole]


def test_awkward_white_space_is_the_librarys_own():
    import random

    rng = random.Random(2)
    encoder = token_store.PieceEncoder(token_store.vocabulary())
    texts = ["".join(rng.choices(rng.choice([["a", "Bc", " ", " ", "\n", "\t", "1", ".", "é", "$&"], ["a", " ", "'s", "don't", "²", "×", "é", "\n"], ["a", " ", "\u3000", "\xa0", "😀", "\x1d", "\x00"]]), k=rng.randint(0, 25))) for _ in range(9000)]
    whole = encoder.library.encode_batch(texts, add_special_tokens=False)
    assert [np.frombuffer(b, encoder.kind).tolist() for b in encoder.encode(texts)] == [e.ids for e in whole]


def _thue_morse(levels, a=b"a", b=b"b"):
    for _ in range(levels):
        a, b = a + b, b + a
    return a, b


def test_pieces_with_one_name_are_told_apart():
    """No polynomial modulo 2 ** 64 tells this word from its complement."""
    for levels in (10, 11, 12):
        one, other = (t.decode() for t in _thue_morse(levels))
        encoder = token_store.PieceEncoder(token_store.vocabulary())
        texts = [one, other, f"x {one} {other} y", f"{other} and {one}1{other}\n", "plain words", other + "c"]
        for group in (texts, texts[::-1], [other], [one], texts):
            whole = encoder.library.encode_batch(group, add_special_tokens=False)
            assert [np.frombuffer(b, encoder.kind).tolist() for b in encoder.encode(group)] == [e.ids for e in whole]


def test_the_table_starts_anew(monkeypatch):
    from superstep.llm import piece_table

    monkeypatch.setattr(piece_table, "MOST_BYTES", 2000)
    encoder = token_store.PieceEncoder(token_store.vocabulary())
    texts = [" ".join(f"word{chr(97 + k % 26)}{chr(97 + j % 26)}" * (1 + j % 3) for j in range(200)) for k in range(40)]
    for t in texts:
        assert np.frombuffer(encoder.encode([t])[0], encoder.kind).tolist() == encoder.library.encode(t, add_special_tokens=False).ids
