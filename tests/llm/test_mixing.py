import math
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from superstep.llm import mixing as m


def frame(spark, sizes, extra=()):
    """sizes: source -> (documents, text length)."""
    rows, k = [], 0
    for s, (n, size) in sizes.items():
        for _ in range(n):
            rows.append((k, "x" * size, s, "own"))
            k += 1
    return spark.createDataFrame(rows + list(extra), "doc_id long, text string, source string, copy string")


def shares(spark, tokens):
    return spark.createDataFrame([(t / sum(tokens),) for t in tokens], "share double")


def test_power_meets_the_entropy(spark):
    tokens = [1000, 300, 50, 7]
    for target in (1.0, 1.2, 1.38):
        p = m.solve(shares(spark, tokens), entropy=target, max_repetition=None)
        w = [(t / sum(tokens)) ** p for t in tokens]
        w = [x / sum(w) for x in w]
        assert -sum(x * math.log(x) for x in w) == pytest.approx(target, abs=1e-8)
    assert m.solve(shares(spark, tokens), entropy=9.0, max_repetition=None) == 0.0
    assert m.solve(shares(spark, [5, 5]), entropy=m.most_entropy(2) - 1e-9, max_repetition=None) == 1.0


def test_power_meets_the_repetition_limit(spark):
    assert (1000 / 7) ** (1 - m.solve(shares(spark, [1000, 300, 50, 7]), max_repetition=2.0)) == pytest.approx(2.0, abs=1e-6)
    assert m.solve(shares(spark, [1000, 900]), max_repetition=2.0) == 0.0
    with pytest.raises(ValueError):
        m.solve(shares(spark, [1]), entropy=1.0, max_repetition=1.0)


def test_every_document_is_read_and_shares_follow_the_weights(spark):
    sizes = {"big": (6000, 30), "mid": (1500, 30), "small": (500, 30)}
    docs = frame(spark, sizes)
    planned = m.plan(docs, max_repetition=2.0)
    weights = {r._source[2:]: r.weight for r in planned.select("_source", "weight").distinct().collect()}
    rows = m.apply(docs, planned).select("doc_id", "source", "copy").collect()
    copies = Counter(r.doc_id for r in rows)
    assert set(copies) == set(range(8000)) and len({(r.doc_id, r.copy) for r in rows}) == len(rows)
    read = Counter(r.source for r in rows)
    assert read["big"] == 6000 and read["small"] == pytest.approx(1000, rel=0.03)
    for s, w in weights.items():
        assert read[s] / len(rows) == pytest.approx(w, rel=0.03)


def test_budget_takes_whole_blocks_in_one_order(spark):
    docs = frame(spark, {"a": (5000, 9), "b": (5000, 9)})
    planned = m.plan(docs, max_repetition=1.0, budget=60_000)
    blocks = defaultdict(list)
    for r in planned.where("_source = 's:a'").orderBy("place").collect():
        blocks["share"].append(r.share)
    share = blocks["share"]
    assert share == sorted(share, reverse=True) and sum(0 < x < 1 for x in share) <= 1
    read = m.apply(docs, planned).groupBy("source").count().collect()
    assert all(r["count"] == pytest.approx(3000, rel=0.02) for r in read)


def test_nulls_repeats_and_empty_tables(spark):
    extra = [(None, None, None, "own"), (1, None, "a", "own"), (1, None, "a", "own"), (None, "y" * 100_000, None, "own"), (5, "", "no tokens but an end", "own")]
    docs = frame(spark, {"a": (40, 5)}, extra)
    rows = m.mix(docs).collect()
    seen = Counter((r.doc_id, r.text, r.source) for r in rows)
    for d in docs.collect():
        assert seen[d.doc_id, d.text, d.source] >= 1
    assert m.mix(docs.limit(0)).collect() == []
    assert m.mix(spark.createDataFrame([(1, None, "a")], "doc_id long, text string, source string")).count() == 1


def test_each_pass_has_an_order_of_its_own(spark):
    docs = frame(spark, {"big": (3000, 20), "small": (400, 20)})
    planned = m.plan(docs, max_repetition=10.0)
    places = {r.block: r.places for r in planned.where("_source = 's:small'").collect()}
    assert {len(p) for p in places.values()} == {8}  # seven whole passes and the one behind them
    for k in range(8):
        assert sorted(p[k] for p in places.values()) == list(range(1, len(places) + 1))
    rows = m.apply(docs, planned).where("source = 'small'").collect()
    assert all(r.place == places[r.block][r.copy - 1] for r in rows)
    assert len({tuple(sorted(places, key=lambda b: places[b][k])) for k in range(7)}) == 7


def test_columns_named_like_the_plans_pass_through(spark):
    names = ["share", "passes", "places", "weight", "repetition", "_source", "_block", "_u", "tokens", "pass", "_in_0", "_of_block"]
    docs = frame(spark, {"a": (30, 5), "b": (10, 5)}).selectExpr("*", *[f"doc_id as `{n}`" for n in names])
    rows = m.mix(docs).collect()
    assert {r.doc_id for r in rows} == set(range(40)) and all(r[n] == r.doc_id for r in rows for n in names)


def test_the_sql_agrees(spark, sf_dir):
    import duckdb
    import pandas as pd

    rows = [(k, "x" * (k % 17), ["a", "a", "a", "a", "b", None, "c"][k % 7]) for k in range(900)] + [(None, "none", "b"), (7, None, "a"), (1000, None, "empty")]
    documents = pd.DataFrame(rows, columns=["doc_id", "text", "source"]).astype({"doc_id": "Int64"})
    want = duckdb.sql(m.ORACLE_SQL).fetchall()
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("n_tokens", m.tokens_of(F.col("text"))).drop("text")
    got = m.mix(docs, tokens="n_tokens").select("doc_id", "source", "n_tokens", "copy", "block", "place").collect()
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str) and len(documents) < len(want)


def test_a_plan_too_large_to_send_is_joined_by_a_shuffle(spark, monkeypatch):
    docs = frame(spark, {"a": (300, 5), "b": (100, 5)})
    sent = sorted(map(tuple, m.mix(docs).collect()))
    monkeypatch.setattr(m, "BROADCAST_PLACES", 0)
    assert sorted(map(tuple, m.mix(docs).collect())) == sent


def test_no_python(spark):
    plan = m.mix(frame(spark, {"a": (4, 5)}))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and F is not None
