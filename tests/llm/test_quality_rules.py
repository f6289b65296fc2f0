import re

from superstep.llm import quality_rules as q

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute(text):
    text = text or ""
    words = WORD.findall(text)
    windows = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    covered = {i + k for i, w in enumerate(windows) if windows.count(w) > 1 for k in range(5)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), sum(x in lines[:i] for i, x in enumerate(lines)), len(covered))


TEXTS = [None, "", " \n\t", "one two", "a b c d e a b c d e", "x " * 40, "é b c d # <a> &\n same\n same\n\nsame", "a b c d e f g h i j k", "1 2 3 4 5 6 1 2 3 4 5 9 9 9 9 9 9", "# " * 12]


def test_counts_against_brute_force():
    for t in TEXTS:
        assert q.counts(t) == brute(t), t


def test_hosts_and_documents(spark):
    good = " ".join(f"word{k}" for k in range(30))
    rows = [(k, good, "good") for k in range(30)] + [(100 + k, "x " * 40, "bad") for k in range(29)] + [(129, good, "bad"), (200, good, None), (201, None, None)]
    docs = spark.createDataFrame([(i, t, s, "own") for i, t, s in rows + [(0, good, "good")]], "doc_id long, text string, source string, kept string")
    got = {}
    for r in q.judge(docs).collect():
        got.setdefault(r.doc_id, []).append(r)
    assert len(got[0]) == 2 and all(r.kept for i, rs in got.items() for r in rs if i < 30)
    assert not got[129][0].base_failed and not got[129][0].kept and not got[129][0].host_ok
    assert got[200][0].kept and got[201][0].base_failed and not got[201][0].kept
    assert q.judge(docs.limit(0)).collect() == []


def test_rare_host_is_shrunk(spark):
    """One failing document of a new host does not condemn it when hosts are alike otherwise."""
    good = " ".join(f"word{k}" for k in range(30))
    rows = [(h * 100 + k, good if k else "short", f"h{h}") for h in range(20) for k in range(20)] + [(9999, "short", "new")]
    verdicts = {r.host: r for r in q.host_verdicts(q.measure(spark.createDataFrame(rows, "doc_id long, text string, source string"))).collect()}
    assert all(r.host_ok for h, r in verdicts.items() if h != "new") and verdicts["new"].host_rate < 1


def test_long_text():
    assert q.counts("w " * 200_000)[4] == 200_000
