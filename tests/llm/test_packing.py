import random

import pandas as pd

from superstep.llm import packing as p


def brute(rows, capacity, per_source):
    """Every open bin looked at for every piece, in the same order."""
    pieces = []
    for at, (doc, size, source, cluster) in enumerate(sorted(rows, key=lambda r: (r[0], r[1]))):
        parts = [capacity] * (size // capacity) + ([size % capacity] if size % capacity or not size else [])
        pieces += [(-x, at, k, doc, source, cluster) for k, x in enumerate(parts)]
    bins, out = [], []
    for size, _, k, doc, source, cluster in sorted(pieces, key=lambda x: x[:3]):
        fit = [
            (b["room"], i) for i, b in enumerate(bins)
            if b["room"] >= -size and b["sources"].count(source) < per_source and cluster not in b["clusters"]
        ]
        if fit:
            i = min(fit)[1]
        else:
            i = len(bins)
            bins.append({"room": capacity, "sources": [], "clusters": set()})
        bins[i]["room"] += size
        bins[i]["sources"].append(source)
        bins[i]["clusters"].add(cluster)
        out.append((doc, k, i))
    return out


def test_against_brute_force():
    rng = random.Random(4)
    for n, per in ((400, 1), (400, 2), (900, 4)):
        rows = [(k, rng.choice([rng.randint(0, 99), rng.randint(0, 300)]), rng.choice(["hot"] * 3 + [f"s{j}" for j in range(70)]), rng.choice([1, 2, 1000 + k])) for k in range(n)]
        found = p.pack(pd.DataFrame(rows, columns=["doc_id", "n_tokens", "source", "cluster"]), 100, per)
        assert list(found[["doc_id", "piece", "bin"]].itertuples(index=False, name=None)) == brute(rows, 100, per)


def test_whole_documents_and_no_conflicts(spark):
    rng = random.Random(1)
    texts = ["copy text"] * 30 + ["w" * rng.randint(0, 400) for _ in range(200)] + ["long " * 5000, None, "", None]
    rows = [(k, t, rng.choice(["hot", "hot", "b", None]), 7) for k, t in enumerate(texts)] + [(None, "no id", "b", 7), (3, "copy text", "b", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, bin int")
    packed = p.best_fit(docs, 256, 2, task_rows=60).toPandas()
    sizes = packed.groupby("doc_id")["n_tokens"].sum()
    for k, t, _, _ in rows:
        if k is not None and k != 3:
            assert sizes[k] == (0 if t is None else len(t) + 1)
    bins = packed.groupby(["task", "bin"])
    assert (bins["n_tokens"].sum() <= 256).all()
    assert (packed.dropna(subset=["source"]).groupby(["task", "bin", "source"]).size() <= 2).all()
    copies = packed[packed["doc_id"].lt(30).fillna(False)]
    assert not copies.duplicated(["task", "bin"]).any()
    for _, b in bins:
        b = b.sort_values("position")
        assert b["start"].tolist() == [0, *b["n_tokens"].cumsum().tolist()[:-1]]
    assert p.best_fit(docs.limit(0)).collect() == []
    assert p.report(spark.createDataFrame(packed[["task", "bin", "n_tokens"]])).first().pieces == len(packed)


def test_a_column_of_clusters_keeps_near_copies_apart(spark):
    rows = [(k, f"text {k}", f"s{k}", 7 if k < 6 else None) for k in range(20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, component_id long")
    packed = p.best_fit(docs, 1000, clusters="component_id").toPandas()
    near = packed[packed["doc_id"] < 6]
    assert len(packed) == 20 and near["bin"].nunique() == 6
    assert p.best_fit(docs, 1000).toPandas()["bin"].nunique() == 1
