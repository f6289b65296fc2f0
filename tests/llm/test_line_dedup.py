import random

from pyspark.sql import functions as F

from superstep.llm import line_dedup as d

SPACE = " \t\n\x0b\x0c\r"
UP = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def key(line):
    return line.strip(SPACE).translate(UP)


def brute(rows, least):
    docs = {}
    for r in set(rows):
        for k in {key(x) for x in (r[1] or "").split("\n")} - {""}:
            docs[k] = docs.get(k, 0) + 1
    out = []
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if docs.get(key(x), 0) < least]
        out.append((i, len(lines), len(lines) - len(kept), "\n".join(kept)))
    return sorted(out, key=str)


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "own", 3) for i, t in rows], "doc_id long, text string, kept_text string, position int")


def run(spark, rows, least):
    docs = frame(spark, rows)
    found = d.apply(docs, d.drop_common(docs, least))
    return sorted(((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in found.collect()), key=str)


def test_against_brute_force(spark):
    rng = random.Random(5)
    pool = ["a", " A\t", "É", "é", "ã", "Ã", "ã\x89", "", "  ", "long line " * 50, "x ", "b\r", "B", "🙂 q", "×", "Þ", "þ"]
    rows = [(k, "\n".join(rng.choices(pool, k=rng.randint(1, 200)))) for k in range(40)]
    rows += [(100, None), (101, ""), (None, "a\nb"), (None, "a\nb"), (7, rows[7][1]), (102, "\n" * 300 + "a")]
    for least in (2, 10, 30):
        assert run(spark, rows, least) == brute(rows, least)


def test_empty_table(spark):
    assert run(spark, [], 2) == []


def test_bits_beyond_the_first_word(spark):
    rows = [(k, "\n".join(["own %d %d" % (k, j) if j % 3 else "Shared" for j in range(500)])) for k in range(3)]
    assert run(spark, rows, 3) == brute(rows, 3)


def test_keep_first(spark):
    docs = frame(spark, [(1, "a\nb\nA"), (2, "b\nc"), (3, "c \nd\n\n")])
    kept = {r.doc_id: r.kept_text for r in d.apply(docs, d.keep_first(docs)).collect()}
    assert kept == {1: "a\nb", 2: "c", 3: "d\n\n"}


def test_bitmaps_too_large_to_send_are_joined_by_a_shuffle(spark):
    rows = [(k, "\n".join(["own %d %d" % (k, j) if j % 3 else "Shared" for j in range(90)])) for k in range(9)] + [(None, "Shared"), (None, "Shared"), (50, None)]
    docs = frame(spark, rows)
    found = d.apply(docs, d.drop_common(docs, 3), broadcast_bytes=0)
    assert sorted(((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in found.collect()), key=str) == brute(rows, 3)


def test_firsts_are_counted_where_they_are_dropped(spark):
    docs = frame(spark, [(2, "a\nb\na"), (1, "x\nA"), (3, "a\nB\nx")])
    found = d.apply(docs, d.drop_common(docs, 2)).collect()
    assert {r.doc_id: (r.n_dropped, r.n_first) for r in found} == {1: (2, 2), 2: (3, 1), 3: (3, 0)}


def test_text_is_not_shuffled_for_small_bitmaps(spark):
    docs = frame(spark, [(1, "a\nb")])
    plan = d.apply(docs, d.drop_common(docs))._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_no_python_and_no_text_in_the_line_shuffle(spark):
    docs = frame(spark, [(1, "a\nb")])
    bitmaps = d.drop_common(docs)
    assert set(bitmaps.columns) == {"doc_id", "text_hash", "dropped", "firsts"}
    plan = d.apply(docs, bitmaps)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert F is not None
