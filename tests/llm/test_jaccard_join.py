import random

import numpy as np
import pyarrow as pa
import pytest

from superstep.llm import jaccard_join as j

UP = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def word_sets(rows, k):
    out = []
    for _, t in rows:
        w = (t or "").translate(UP).encode().split()
        out.append({tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set())
    return out


def brute(rows, k, similarity):
    sets = word_sets(rows, k)
    up = list(range(len(rows)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    links = [0] * len(rows)
    for a in range(len(rows)):
        for b in range(a):
            if rows[a][0] is None or rows[b][0] is None or not sets[a] or not sets[b]:
                continue
            if 100 * len(sets[a] & sets[b]) >= similarity * len(sets[a] | sets[b]):
                links[a] += 1
                links[b] += 1
                up[find(a)] = find(b)
    least = {}
    for x, (i, _) in enumerate(rows):
        if i is not None:
            least[find(x)] = min(i, least.get(find(x), i))
    return sorted(((i, len(sets[x]), least[find(x)] if i is not None else None, links[x]) for x, (i, _) in enumerate(rows)), key=str)


def corpus(seed, base=12, copies=14, length=40):
    rng = random.Random(seed)
    vocabulary = [f"w{k}" for k in range(60)]
    passage = " ".join(rng.choices(vocabulary, k=25))
    texts = []
    for _ in range(base):
        words = rng.choices(vocabulary, k=rng.randint(1, length))
        for _ in range(rng.randint(1, copies)):
            new = list(words)
            for _ in range(rng.choice([0, 0, 1, 1, 2, 4])):
                new[rng.randrange(len(new))] = rng.choice(vocabulary).upper()
            texts.append((" " if rng.random() < 0.5 else "\n").join(new))
        texts.append(passage + " " + " ".join(rng.choices(vocabulary, k=rng.randint(0, 6))))
    rng.shuffle(texts)
    return [(3 * i + 1, t) for i, t in enumerate(texts)]


def run(spark, rows, k, similarity, **more):
    docs = spark.createDataFrame([(*r, "own") for r in rows], "doc_id long, text string, component_id string")
    return sorted((tuple(r) for r in j.components(docs, k, similarity, **more).collect()), key=str)


@pytest.mark.parametrize("k,similarity", [(3, 90), (5, 80), (1, 50)])
def test_against_all_pairs(spark, k, similarity):
    rows = corpus(similarity)
    assert run(spark, rows, k, similarity) == brute(rows, k, similarity)


@pytest.mark.parametrize("weight", [400, 60, 1])
def test_split_regions_lose_and_repeat_no_link(spark, weight):
    rows = corpus(7, base=5, copies=30)
    assert run(spark, rows, 2, 70, region_weight=weight) == brute(rows, 2, 70)


def test_odd_rows(spark):
    rows = [(5, None), (6, ""), (7, " \n"), (8, "one"), (9, "ONE"), (10, "one two"), (None, "one"), (None, None), (9, "one"), (11, "É b c"), (12, "é b c"), (3, "long " * 50_000), (4, "x\xa0y b c")]
    assert run(spark, rows, 3, 90) == brute(rows, 3, 90)
    assert run(spark, [], 3, 90) == []


def test_one_document_of_each_group_stays(spark):
    rows = [(4, "a b c d e f"), (2, "A b c d e f"), (9, "other words that stand alone"), (None, "a b c d e f"), (9, "other words that stand alone"), (7, None), (8, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = sorted((tuple(r) for r in j.keep_one(docs).collect()), key=str)
    assert kept == sorted([(2, "A b c d e f"), (9, "other words that stand alone"), (None, "a b c d e f"), (7, None), (8, "")], key=str)


def test_each_text_of_an_id_follows_its_own_component(spark):
    a, b = "a b c d e f", "other words that stand alone here"
    rows = [(3, a), (5, a), (5, b), (5, b), (6, None), (6, None), (None, b), (7, b + " x " * 0)]
    kept = sorted((tuple(r) for r in j.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect()), key=str)
    assert kept == sorted([(3, a), (5, b), (6, None), (6, None), (None, b)], key=str)


def test_keep_one_by_a_shuffle(spark, monkeypatch):
    docs = spark.createDataFrame(corpus(3), "doc_id long, text string")
    sent = sorted(map(tuple, j.keep_one(docs).collect()))
    monkeypatch.setattr(j, "BROADCAST_ROWS", 0)
    assert sorted(map(tuple, j.keep_one(docs).collect())) == sent and len(sent) < docs.count()


@pytest.mark.parametrize("similarity", [50, 80, 90, 100])
def test_region_join_against_all_pairs(similarity):
    """Groups of near copies (whose shingles most sets have), far sets and equal sizes together."""
    rng = np.random.default_rng(similarity)
    for case in range(30):
        base = [np.unique(rng.integers(0, 400, int(rng.integers(3, 40)))) for _ in range(int(rng.integers(1, 4)))]
        sets = []
        for _ in range(int(rng.integers(0, 60))):
            b = base[int(rng.integers(len(base)))]
            keep = b[rng.random(len(b)) < rng.choice([1.0, 0.95, 0.8])]
            sets.append(np.unique(np.concatenate([keep, rng.integers(0, 400, int(rng.integers(0, 4)))])).astype(np.uint64))
        sets = [s for s in sets if len(s)]
        got = [(min(x, int(y)), max(x, int(y))) for x, ys in j.join_sets(sets, similarity) for y in ys]
        want = []
        for x in range(len(sets)):
            for y in range(x + 1, len(sets)):
                common = len(set(sets[x].tolist()) & set(sets[y].tolist()))
                if 100 * common >= similarity * (len(sets[x]) + len(sets[y]) - common):
                    want.append((x, y))
        assert sorted(got) == want


def test_a_dense_region_costs_little_more_than_its_links():
    import time

    rng = np.random.default_rng(1)
    base = rng.integers(0, 1 << 62, 61)
    sets = []
    for k in range(4000):
        own = base.copy()
        own[rng.integers(0, 59) + np.arange(3)] = rng.integers(1 << 62, 1 << 63, 3)
        sets.append(np.unique(own).astype(np.uint64))
    began = time.process_time()
    pairs = sum(len(ys) for _, ys in j.join_sets(sets, 80))
    assert pairs == 4000 * 3999 // 2 and time.process_time() - began < 5


@pytest.mark.parametrize("most", [40, 9])
def test_regions_of_too_many_sets_are_split(spark, monkeypatch, most):
    monkeypatch.setattr(j, "REGION_SETS", most)
    rows = corpus(11, base=3, copies=40)
    assert run(spark, rows, 2, 70) == brute(rows, 2, 70)


def test_centres_of_one_dense_group_are_one():
    rng = np.random.default_rng(4)
    base = np.unique(rng.integers(0, 1 << 63, 100).astype(np.uint64))
    near = [np.delete(base, k) for k in range(8)]
    assert len(j.apart(near, 80)) == 1
    assert len(j.apart(near + [np.unique(rng.integers(0, 1 << 63, 50).astype(np.uint64))], 80)) == 2


def test_windows_hold_every_close_pair():
    """Two sets within the distance always share one of their windows, whatever the order."""
    rng = np.random.default_rng(1)
    levels = rng.integers(9, 60, 1 << j.SKETCH_BITS).astype(np.uint8)
    for _ in range(300):
        n = int(rng.integers(1, 80))
        a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
        for similarity in (80, 90):
            drop = int(len(a) * (100 - similarity) / 100)
            b = np.delete(a, rng.choice(len(a), drop, replace=False)) if drop else a
            if 100 * len(b) >= similarity * len(a):
                large, _ = j.pivots_of(a, levels, similarity)
                small, inner = j.pivots_of(b, levels, similarity)
                assert set(large.tolist()) & set(small[inner].tolist())


def test_voronoi_cells_hold_every_close_pair():
    rng = np.random.default_rng(2)
    base = np.unique(rng.integers(0, 1 << 63, 60).astype(np.uint64))
    sets = []
    for _ in range(80):
        keep = base[rng.random(len(base)) < rng.choice([0.2, 0.6, 0.95])]
        sets.append(np.unique(np.concatenate([keep, rng.integers(0, 1 << 63, int(rng.integers(0, 30))).astype(np.uint64)])))
    centres = sets[:5]
    cells = [set(j.cells_of(s, centres, 80)[0]) for s in sets]
    homes = [j.cells_of(s, centres, 80)[1] for s in sets]
    for x in range(len(sets)):
        for y in range(x):
            common = len(np.intersect1d(sets[x], sets[y]))
            if 100 * common >= 80 * (len(sets[x]) + len(sets[y]) - common):
                assert homes[x] in cells[x] & cells[y] and homes[y] in cells[x] & cells[y]


def drift(length=20, count=120):
    """Each text is a window one word further on: neighbours are close, the ends share nothing."""
    return [(3 * i + 1, " ".join(f"d{k}" for k in range(i, i + length))) for i in range(count)]


def test_voronoi_counts_partners_of_far_documents_once():
    sets = [j.shingles(t, 1) for _, t in drift()]
    centres = sets[40:42]
    found = [j.cells_of(s, centres, 70) for s in sets]
    mixed = 0
    for x in range(len(sets)):
        for y in range(x):
            common = len(np.intersect1d(sets[x], sets[y]))
            if 100 * common >= 70 * (len(sets[x]) + len(sets[y]) - common):
                assert max(found[x][1], found[y][1]) in set(found[x][0]) & set(found[y][0])
                mixed += (found[x][1] == len(centres)) != (found[y][1] == len(centres))
    assert mixed


def test_links_of_far_documents_are_counted():
    rows = drift()
    sets = [j.shingles(t, 1) for _, t in rows]
    centres, parts = sets[40:42], {}
    for (_, text), s in zip(rows, sets):
        cells, home = j.cells_of(s, centres, 70)
        for cell in cells:
            row = dict.fromkeys(("size_class", "block", "in_class", "in_a", "in_b"), -1)
            parts.setdefault(cell, []).append(row | {"part": str(cell), "fp": j.fingerprint(s), "n": len(s), "mult": 1, "text": text, "home": home, "in_cell": cell})
    links = dict.fromkeys(map(j.fingerprint, sets), 0)
    for cell in sorted(parts):
        for batch in j._join_regions(1, 70)([pa.RecordBatch.from_pylist(parts[cell])]):
            for r in batch.to_pylist():
                links[r["fp"]] += r["links"]
    assert [links[j.fingerprint(s)] for s in sets] == [n for *_, n in sorted(brute(rows, 1, 70))]
