import itertools
import math
import zlib

import numpy as np

from superstep.llm import language_id as l


def test_forward_backward_against_enumeration():
    rng = np.random.default_rng(0)
    scores, lengths, t = rng.normal(size=(3, 5, 3)), np.array([5, 3, 1]), rng.normal(size=(3, 3))
    got, expected = l.forward_backward(scores, lengths, t)
    light = l.marginals(scores, lengths, t)
    total_t = np.zeros((3, 3))
    for c, n in enumerate(lengths):
        want, z, pairs = np.zeros((n, 3)), 0.0, np.zeros((3, 3))
        for path in itertools.product(range(3), repeat=int(n)):
            w = np.exp(sum(scores[c, k, y] for k, y in enumerate(path)) + sum(t[a, b] for a, b in zip(path, path[1:])))
            z += w
            for k, y in enumerate(path):
                want[k, y] += w
            for a, b in zip(path, path[1:]):
                pairs[a, b] += w
        assert np.allclose(got[c, :n], want / z) and np.allclose(light[c, :n], want / z)
        assert not got[c, n:].any()
        total_t += pairs / z
    assert np.allclose(expected, total_t)


def rows(spark):
    return [(r.doc_id, r.text, r.lang) for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()]


def test_held_out_accuracy_and_code_switching(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    truth = {i: lang for i, _, lang in rows(spark)}
    got = l.identify(docs).collect()
    assert len(got) == len(truth) and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert all(0 <= r.score <= 1 for r in got)
    out = [r for r in got if r.held_out]
    assert sum(r.lang_pred == truth[r.doc_id] for r in out) / len(out) > 0.96
    labeller = l.Labeller(l.fit(docs))
    mixed = labeller.words("the of and that with for the in les des dans une pour est avec les")
    assert [lang for _, lang in mixed[:6]] == ["en"] * 6 and [lang for _, lang in mixed[-6:]] == ["fr"] * 6


def test_labels_of_held_out_rows_change_nothing(spark):
    docs = [(i, t, lang) for i, t, lang in rows(spark)[:300]]
    schema = "doc_id long, text string, lang string"
    plain = l.identify(spark.createDataFrame(docs, schema)).collect()
    changed = [(i, t, "xx" if zlib.crc32(str(i).encode()) % 4 == 2 else lang) for i, t, lang in docs]
    assert sorted(l.identify(spark.createDataFrame(changed, schema)).collect()) == sorted(plain)


def test_odd_rows(spark):
    some = [(i, t, lang, 1.0) for i, t, lang in rows(spark)[:200]]
    odd = [(9001, None, "en", 1.0), (9002, "", "en", 1.0), (9003, "123 $$$ \n 4", None, 1.0), (None, "the of and that", None, 1.0), (9004, "the of and " * 60_000, None, 1.0), (9004, "the of", None, 1.0)]
    docs = spark.createDataFrame(some + odd, "doc_id long, text string, lang string, score double")
    got = {}
    for r in l.identify(docs).collect():
        got.setdefault(r.doc_id, []).append(r)
    assert all((got[k][0].lang_pred, got[k][0].score) == ("und", 0.0) for k in (9001, 9002, 9003))
    assert len(got[9004]) == 2 and got[9004][0].lang_pred == "en" and got[None][0].lang_pred == "en" and not got[None][0].held_out
    assert l.identify(docs.limit(0)).collect() == []
    unlabelled = docs.selectExpr("doc_id", "text", "cast(null as string) as lang")
    assert {r.lang_pred for r in l.identify(unlabelled).collect()} == {"und"}


def test_long_documents_and_many_languages_are_labels(spark):
    """Each language has its own letters; one has only documents longer than training reads, and there are more than 64."""
    names = [f"l{k:02}" for k in range(66)] + ["zz"]
    ids = [i for i in range(1000) if zlib.crc32(str(i).encode()) % 4 != 2]
    words = {n: chr(0x4E00 + 7 * k) * 3 for k, n in enumerate(names)}
    rows = [(ids[k], f"{words[n]} " * (l.SAMPLE_CHARS if n == "zz" else 40), n) for k, n in enumerate(names)]
    model = l.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert model.languages == names
    assert l.Labeller(model).predict([words["zz"], words["l65"]])[0] == ["zz", "l65"]


def brute_mass(model, text):
    """Forward-backward in plain loops, one word and label at a time."""
    labels = range(len(model.languages))
    t = np.exp(model.transitions.astype(float))
    total = np.zeros(len(model.languages))
    for line in (text or "").split("\n"):
        words = l.words_of(line)
        for at in range(0, len(words), l.CHAIN):
            psi = []
            for w in words[at : at + l.CHAIN]:
                f = l.features(w, model.lexicons)
                psi.append([math.exp(sum(float(model.weights[k, y]) for k in f) / math.sqrt(len(f))) for y in labels])
            ahead = [psi[0]]
            for p in psi[1:]:
                new = [sum(ahead[-1][a] * t[a, y] for a in labels) * p[y] for y in labels]
                ahead.append([v / sum(new) for v in new])
            behind = [[1.0] * len(labels)]
            for p in psi[:0:-1]:
                new = [sum(t[y, b] * p[b] * behind[0][b] for b in labels) for y in labels]
                behind.insert(0, [v / sum(new) for v in new])
            for a, b in zip(ahead, behind):
                z = sum(x * y for x, y in zip(a, b))
                total += [x * y / z for x, y in zip(a, b)]
    return total


def test_predictions_against_plain_loops(spark):
    """The query's rows, every one of them against the model applied word by word."""
    docs = spark.createDataFrame([(i, t, lang) for i, t, lang in rows(spark) if len(t) < 3000][:120], "doc_id long, text string, lang string")
    model = l.fit(docs)
    texts = {r.doc_id: r.text for r in docs.collect()}
    found = l.identify(docs).collect()
    assert len(found) == len(texts)
    for r in found:
        mass = brute_mass(model, texts[r.doc_id])
        if not mass.sum():
            assert (r.lang_pred, r.score) == (l.UNKNOWN, 0.0)
            continue
        assert abs(r.score - mass.max() / mass.sum()) < 1e-3
        near = [n for n, m in zip(model.languages, mass) if m > mass.max() - 1e-3 * mass.sum()]
        assert r.lang_pred in near


def test_the_sample_does_not_depend_on_partitions(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    one, other = l.fit(docs.repartition(7), per_language=20), l.fit(docs.union(docs).coalesce(1), per_language=20)
    # twice as many rows are drawn half as often, so compare a table with itself dealt otherwise
    again = l.fit(docs.repartition(3, "lang"), per_language=20)
    assert one.languages == again.languages == other.languages and (one.weights == again.weights).all() and one.lexicons == again.lexicons
