"""URL filters: rules found through the rarest literal token that each needs.

Two kinds of rule.  A *site rule* names a host and a path prefix; it fits the
host, every subdomain, and every path that starts with the prefix, and the
longest fitting rule decides (of equally long ones the first in the list).  A *pattern rule* is a regular expression with
literal tokens that any match must contain; pattern rules decide where no site
rule fits, blocks before allows, and ``DEFAULT_VERDICT`` holds elsewhere.

Every rule is filed under one of its literal tokens: the one seen least often
over all URLs of the input.  Each URL is cut into tokens, the tokens fetch
candidate rules by a hash join with the (size-checked) rule table, and only
the fetched candidates evaluate their expressions.  A rule without a literal
token would have to run on every URL, so it is refused.

Everything is a DataFrame expression.  The exploded tokens of one URL stay in
one task until the partial aggregate has folded them into one row, so the
shuffle carries one narrow row for each URL.

Defined results: a null URL, or one without ``://``, has empty host and path,
no site rule fits it, and a null one has the default verdict; a URL of any
length is judged whole, line feeds included; repeated rows are judged each for itself; an empty
table gives an empty result; other columns of the input pass through unless
their name is one of the result's, in which case the result's wins.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TOKEN_CUT = "[^a-z0-9]+"
DEFAULT_VERDICT = "allow"
#: A rule list beyond this many rows is joined by shuffle instead of broadcast.
BROADCAST_RULES = 200_000
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


#: Columns of the rule table, besides the token.
_RULE = {
    "rule_no": "int", "kind": "string", "rule_name": "string", "rule_verdict": "string",
    "rule_host": "string", "rule_path": "string", "expression": "string", "weight": "int",
}


@dataclass(frozen=True)
class SiteRule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return f"{self.host}{self.path}"

    def tokens(self) -> list[str]:
        """Tokens that any fitting URL contains whole: a path's last piece may go on in the URL."""
        whole = re.split(TOKEN_CUT, self.host.lower())
        whole += re.split(TOKEN_CUT, self.path.lower())[:-1]
        return sorted({t for t in whole if t})


@dataclass(frozen=True)
class PatternRule:
    verdict: str
    name: str
    pattern: str
    literals: tuple[str, ...]

    def tokens(self) -> list[str]:
        return sorted(set(self.literals))


#: Fixed values of the site rule list.
SITE_RULES = (
    SiteRule("allow", "org", "/"),
    SiteRule("block", "example.org", "/es/"),
    SiteRule("block", "example.org", "/en/1"),
    SiteRule("allow", "com", "/fr/"),
    SiteRule("block", "com", "/de/"),
)

#: General patterns, over the lower-cased URL.
PATTERN_RULES = (
    # one rule for each spelling, since each has another token; php-session is the fourth
    PatternRule("block", "session-id", r"[?&;]sessionid=", ("sessionid",)),
    PatternRule("block", "session-id", r"[?&;]sessid=", ("sessid",)),
    PatternRule("block", "session-id", r"[?&;]phpsessionid=", ("phpsessionid",)),
    PatternRule("block", "php-session", r"[?&;]phpsessid=", ("phpsessid",)),
    PatternRule("block", "click-tracker", r"[?&]utm_source=[^&#]*&utm_medium=", ("utm", "source", "medium")),
    PatternRule("block", "login-page", r"/(?:wp-)?login(?:\.php)?(?:[/?#]|\z)", ("login",)),
    PatternRule("block", "deep-paging", r"[?&]page=\d{4,}", ("page",)),
    PatternRule("block", "archive-file", r"^[^?#]*\.(?:zip)(?:[?#]|\z)", ("zip",)),
    PatternRule("allow", "article-path", r"/article/\d+", ("article",)),
)


def lower_ascii(c: Column) -> Column:
    return F.translate(c, _UPPER, _LOWER)


def host_of(url: Column) -> Column:
    """Between the first ``://`` and the next of ``/ ? #``; empty without one."""
    return F.coalesce(lower_ascii(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def _rule_table(spark, site_rules, pattern_rules) -> DataFrame:
    """One row for each (rule, token)."""
    rows = []
    for order, r in enumerate(site_rules):
        rows += [(order, "site", r.name, r.verdict, r.host.lower(), r.path, None, len(r.name), t) for t in r.tokens()]
    for order, r in enumerate(pattern_rules, len(site_rules)):
        weight = -1 if r.verdict == "block" else -2  # below every site rule, blocks first
        rows += [(order, "pattern", r.name, r.verdict, None, None, r.pattern, weight, t) for t in r.tokens()]
    found = {r[0] for r in rows}
    if len(found) < len(site_rules) + len(pattern_rules):
        raise ValueError("each rule needs a literal token")
    return spark.createDataFrame(rows, ", ".join(f"{c} {t}" for c, t in _RULE.items()) + ", token string")


def url_tokens(url: Column) -> Column:
    return F.array_remove(F.array_distinct(F.split(lower_ascii(url), TOKEN_CUT)), "")


def index_rules(urls: DataFrame, site_rules=SITE_RULES, pattern_rules=PATTERN_RULES) -> DataFrame:
    """The rule table with the rarest token of each rule over all ``urls``."""
    rules = _rule_table(urls.sparkSession, site_rules, pattern_rules)
    seen = (
        urls.select(F.explode(url_tokens(F.col("url"))).alias("token"))
        .join(F.broadcast(rules.select("token").distinct()), "token", "left_semi")
        .groupBy("token")
        .agg(F.count(F.lit(1)).alias("seen"))
    )
    return (
        rules.join(seen, "token", "left")
        .groupBy(*_RULE)
        .agg(F.min(F.struct(F.coalesce("seen", F.lit(0)).alias("seen"), "token")).alias("least"))
        .select(*_RULE, F.col("least.token").alias("token"))
    )


def judge(pages: DataFrame, site_rules=SITE_RULES, pattern_rules=PATTERN_RULES) -> DataFrame:
    """``pages`` with host, path, rule, verdict and the pattern rule that fitted, if one did."""
    results = ("host", "path", "rule", "verdict", "pattern")
    carried = [c for c in pages.columns if c not in results]
    index = index_rules(pages, site_rules, pattern_rules)
    if len(site_rules) + len(pattern_rules) <= BROADCAST_RULES:
        index = F.broadcast(index)
    cut = pages.select(
        F.monotonically_increasing_id().alias("_row"),
        *[F.col(f"`{c}`").alias(f"_in_{k}") for k, c in enumerate(carried)],
        host_of(F.col("url")).alias("host"),
        path_of(F.col("url")).alias("path"),
        lower_ascii(F.col("url")).alias("_lower"),
    )
    fetched = cut.withColumn("token", F.explode_outer(url_tokens(F.col("_lower")))).join(index, "token", "left")
    host = F.col("host")
    on_site = (host != "") & ((host == F.col("rule_host")) | host.endswith(F.concat(F.lit("."), "rule_host"))) & F.col("path").startswith(F.col("rule_path"))
    fits = F.when(
        F.when(F.col("kind") == "site", on_site).when(F.col("kind") == "pattern", F.expr("_lower RLIKE expression")),
        F.struct("weight", (-F.col("rule_no")).alias("earlier"), "kind", "rule_name", "rule_verdict"),
    )
    best = fetched.groupBy("_row").agg(
        *[F.first(f"_in_{k}").alias(f"_in_{k}") for k in range(len(carried))],
        F.first("host").alias("host"),
        F.first("path").alias("path"),
        F.max(fits).alias("_best"),
    )
    return best.select(
        *[F.col(f"_in_{k}").alias(c) for k, c in enumerate(carried)],
        "host",
        "path",
        F.when(F.col("_best.kind") == "site", F.col("_best.rule_name")).alias("rule"),
        F.coalesce(F.col("_best.rule_verdict"), F.lit(DEFAULT_VERDICT)).alias("verdict"),
        F.when(F.col("_best.kind") == "pattern", F.col("_best.rule_name")).alias("pattern"),
    )


def _oracle() -> str:
    """Every rule tried on every URL, in DuckDB."""
    site = "\n    UNION ALL ".join(
        f"SELECT '{r.verdict}' AS v, '{r.host}' AS h, '{r.path}' AS p" for r in SITE_RULES
    )
    blocks = [r for r in PATTERN_RULES if r.verdict == "block"] + [r for r in PATTERN_RULES if r.verdict != "block"]
    name = " ".join(f"WHEN regexp_matches(l, '{r.pattern}') THEN '{r.name}'" for r in blocks)
    verdict = " ".join(f"WHEN '{r.name}' THEN '{r.verdict}'" for r in blocks)
    upper, lower = f"'{_UPPER}'", f"'{_LOWER}'"
    return f"""
WITH u AS (
  SELECT page_id, url, translate(url, {upper}, {lower}) AS l,
         coalesce(translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), {upper}, {lower}), '') AS host,
         coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path
  FROM pages),
rules AS ({site}),
fit AS (
  SELECT page_id, host, path, l,
         (SELECT max_by(struct_pack(r := h || p, v := v), length(h || p)) FROM rules
          WHERE host <> '' AND (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p)) AS b
  FROM u),
pat AS (SELECT *, CASE {name} END AS pattern_name FROM fit)
SELECT page_id, host, path, b.r AS rule,
       CASE WHEN b IS NOT NULL THEN b.v ELSE CASE pattern_name {verdict} ELSE '{DEFAULT_VERDICT}' END END AS verdict,
       CASE WHEN b IS NULL THEN pattern_name END AS pattern
FROM pat"""


ORACLE_SQL = _oracle()
