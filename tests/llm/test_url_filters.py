import re

from superstep.llm import url_filters as u


def brute(url):
    low = url.translate(str.maketrans(u._UPPER, u._LOWER)) if url is not None else ""
    m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url or "")
    host = m[1].translate(str.maketrans(u._UPPER, u._LOWER)) if m else ""
    path = m[2] if m else ""
    fit = [r for r in u.SITE_RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    if fit:
        best = max(fit, key=lambda r: len(r.name))
        return host, path, best.name, best.verdict, None
    for r in sorted(u.PATTERN_RULES, key=lambda r: r.verdict != "block"):
        if re.search(r.pattern.replace(r"\z", r"\Z"), low):  # the expression alone: its literals follow from it
            return host, path, None, r.verdict, r.name
    return host, path, None, u.DEFAULT_VERDICT, None


URLS = [
    None, "", "no scheme", "http://", "https://EXAMPLE.org/es/1", "http://a.b.example.org/en/12#x", "http://example.org/en/2",
    "http://x.com/fr/3", "http://x.com/de/3?sessionid=1", "http://x.com/it/3?sessionid=1", "ftp://notexample.org/es/", "http://org/",
    "http://x.net/login", "http://x.net/p?page=12345", "http://x.net/p?page=12", "http://x.net/a.zip?b", "mailto:a://b.com/fr/x\ny",
    "http://x.net/article/77", "http://x.net?utm_source=a&utm_medium=b", "http://com/fr/", "x" * 50000 + "://q.org/z", "http://x.net/ÄÖ",
    # a line feed is a character of host or path like others
    "http://evil.net/a.com\n/fr/x", "http://evil.net/a.org\n/x", "http://a\n.com/fr/x", "http://com\n/fr/", "http://com/fr\n/", "\nhttp://COM/de/\n",
    "http://x.net/login\n", "http://x.net/a.zip\n", "http://x.net/\n?sessid=1", "http://org", "http://.org/", "http:///org/",
] * 2


def test_against_every_rule_on_every_url(spark):
    pages = spark.createDataFrame([(k, x, "own") for k, x in enumerate(URLS)], "page_id long, url string, verdict string")
    got = {r.page_id: tuple(r)[2:] for r in u.judge(pages).collect()}
    assert got == {k: brute(x) for k, x in enumerate(URLS)}
    assert u.judge(pages.limit(0)).collect() == []


def test_the_sql_agrees_on_every_url(spark):
    import duckdb

    con = duckdb.connect()
    con.execute("CREATE TABLE pages (page_id BIGINT, url VARCHAR)")
    con.executemany("INSERT INTO pages VALUES (?, ?)", list(enumerate(URLS)))
    rows = con.execute(f"SELECT page_id, host, path, rule, verdict, pattern FROM ({u.ORACLE_SQL}) ORDER BY page_id").fetchall()
    assert rows == [(k, *brute(x)) for k, x in enumerate(URLS)]


def test_of_equally_long_rules_the_first_decides(spark):
    rules = (u.SiteRule("block", "a.org", "/xy"), u.SiteRule("allow", "b.a.org", "/"))[::-1]
    for order in (rules, rules[::-1]):
        got = u.judge(spark.createDataFrame([("http://b.a.org/xyz",)], "url string"), site_rules=order).first()
        longest = max(len(r.name) for r in order)
        assert got.rule == next(r.name for r in order if len(r.name) == longest)


def test_rarest_token_is_chosen(spark):
    pages = spark.createDataFrame([(f"http://a.com/x?utm_source=1&utm_medium={k}",) for k in range(3)] + [("http://a.com/medium",)], "url string")
    chosen = {r.rule_name: r.token for r in u.index_rules(pages).collect()}
    assert chosen["click-tracker"] in ("utm", "source") and chosen["example.org/es/"] == "es"


def test_no_python_in_the_plan(spark):
    plan = u.judge(spark.createDataFrame([(1, "http://a.org/")], "page_id long, url string"))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_every_spelling_of_a_session_is_fetched(spark):
    """Against the expression alone, without the literals."""
    spellings = ("sessid", "sessionid", "phpsessid", "PHPSessionID")
    urls = [f"http://x.net/a{mark}{s}=1" for s in spellings for mark in "?&;"] + ["http://x.net/a?mysessid=1", "http://x.net/sessid/1", "http://x.net/a?sessid"]
    pages = spark.createDataFrame([(x,) for x in urls], "url string")
    got = {r.url: r for r in u.judge(pages).collect()}
    blocked = {x for x in urls if re.search(r"[?&;](?:php)?sess(?:ion)?id=", x.lower())}
    assert len(blocked) == 12 and {x for x in urls if got[x].verdict == "block"} == blocked
    assert all(got[x].pattern == ("php-session" if "phpsessid=" in x else "session-id") for x in blocked)
