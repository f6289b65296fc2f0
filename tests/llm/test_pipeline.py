from collections import Counter

import pandas as pd

import corpus_pipeline as c
from superstep.llm import jaccard_join, language_id, packing
from tests.llm.test_jaccard_join import brute as components
from tests.llm.test_line_dedup import brute as deduped


def read(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")


def test_stages_against_brute_force(spark, sf_dir):
    docs = read(spark).cache()
    rows = {r.doc_id: r for r in docs.collect()}
    first = c.keep_languages(spark, docs, sf_dir).cache()
    kept = {r.doc_id: r for r in first.collect()}
    model = language_id.Labeller(language_id.fit(docs))
    assert set(kept) == {i for i, r in rows.items() if model.predict([r.text])[0][0] != "und"} and len(kept) > 0.95 * len(rows)
    assert first.columns == docs.columns and all(rows[i] == r for i, r in kept.items())

    second = c.drop_common_lines(spark, first, sf_dir).cache()
    want = {i: t for i, _, _, t in deduped([(i, r.text) for i, r in kept.items()], 10)}
    got = second.collect()
    assert {r.doc_id: r.text for r in got} == want and len(got) == len(want)
    assert all(r.n_chars == len(r.text) for r in got if r.text != kept[r.doc_id].text)

    third = c.keep_one_of_near_copies(spark, second, sf_dir).cache()
    linked = components([(i, t) for i, t in want.items()], jaccard_join.SHINGLE, jaccard_join.SIMILARITY)
    assert sorted(r.doc_id for r in third.collect()) == sorted(i for i, _, least, _ in linked if i == least)

    fourth = c.mix_sources(spark, third, sf_dir).cache()
    times = Counter(r.doc_id for r in fourth.collect())
    assert set(times) == {r.doc_id for r in third.collect()} and max(times.values()) <= 2
    assert fourth.columns == docs.columns

    last = c.pack_bins(spark, fourth, sf_dir).toPandas()
    sizes = last.groupby("doc_id")["n_tokens"].sum()
    texts = {r.doc_id: r.text for r in third.collect()}
    assert all(sizes[i] == n * (len(texts[i].encode()) + 1) for i, n in times.items())
    assert (last.groupby(["task", "bin"])["n_tokens"].sum() <= packing.CAPACITY).all()


def test_run_is_the_stages_in_a_row(spark, sf_dir):
    assert [n for n, _ in c.STAGES] == ["language_id", "line_dedup", "jaccard_join", "temperature_mixing", "best_fit_packing"]
    out = c.run(spark, sf_dir)
    assert out.count() > 100 and isinstance(out.limit(1).toPandas(), pd.DataFrame)


def test_empty_and_odd_tables(spark, sf_dir):
    docs = read(spark).limit(0)
    for _, stage in c.STAGES:
        docs = stage(spark, docs, sf_dir)
    assert docs.collect() == []
    odd = spark.createDataFrame(
        [(1, None, "en", "a", 0, "x"), (1, "the of and", "en", "a", 10, "x"), (2, "", None, None, None, "x"), (None, "the of and in", "en", "a", 5, "x"), (3, "the of and", "en", None, 10, "x")] * 2,
        "doc_id long, text string, lang string, source string, n_chars long, component_id string",
    )
    for _, stage in c.STAGES:
        odd = stage(spark, odd, sf_dir)
    assert {r.doc_id for r in odd.collect()} == {1, None}


def test_without_labels_documents_with_a_letter_stay(spark, sf_dir):
    rows = [(1, "the of and", None, "a", 10), (2, "123 $$ _", None, "a", 8), (3, None, None, "a", 0), (4, "\u00e9", None, "a", 1), (5, "", None, "a", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    assert {r.doc_id for r in c.keep_languages(spark, docs, sf_dir).collect()} == {1, 4}


def test_very_long_texts_repeated_ids_and_clashing_columns(spark, sf_dir):
    long = "the of and in that with for was on as " * 30_000
    rows = [(1, long, "en", "a", 9), (2, long + "end", "en", "a", 9), (3, "the of and that", "en", "b", 9), (3, "another text with the same id here", "en", "b", 9), (4, "the of and that", "en", "b", 9)]
    more = ["share", "_text_hash", "kept_text", "n_lines", "lang_pred", "copy", "task", "component_id"]
    docs = spark.createDataFrame([(*r, *["own"] * len(more)) for r in rows], "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} string" for c in more))
    stages = dict(c.STAGES)
    for name in ("language_id", "line_dedup", "temperature_mixing"):
        out = stages[name](spark, docs, sf_dir)
        assert out.columns == list(c.COLUMNS) and {(r.doc_id, r.text) for r in out.collect()} == {r[:2] for r in rows}
    kept = {(r.doc_id, r.text) for r in stages["jaccard_join"](spark, docs, sf_dir).collect()}
    assert len(kept) == 3 and {i for i, _ in kept} == {1, 3}
    assert {r.doc_id for r in stages["best_fit_packing"](spark, docs, sf_dir).collect()} == {1, 2, 3, 4}
