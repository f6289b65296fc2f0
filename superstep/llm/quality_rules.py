"""Quality rules on documents and on their hosts.

``measure`` counts, for each whole text, what the rules look at.  A document
fails when a base rule or one of the ``RULES`` fails.  ``host_verdicts``
aggregates failures by host, shrinks each host's failure rate with a beta
prior fitted to all hosts (method of moments), and condemns a host whose
posterior mean exceeds ``HOST_LIMIT``.  ``judge`` joins the verdicts back.

Measures are written once to the shared folder, so texts are read once.  The
aggregate by host is pre-aggregated in each task; the join back carries a few
numbers a document and is left to Spark, which may split one very large host.

Defined results: a null text has no words and fails; documents of a null host
get no host verdict; repeated rows are judged each for itself; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import scratch

MIN_WORDS = 10
#: Percent of words that may stand in repeated windows.
MAX_REPEAT_PERCENT = 20
WINDOW = 5
#: A host fails when its shrunken failure rate is above this.
HOST_LIMIT = 0.5

_SPACE = b" \t\n\x0b\x0c\r"
_SYMBOLS = b"#*$%&|<>"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def counts(text: str | None) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of one text."""
    text = text or ""
    raw = text.encode()
    words = raw.split()  # bytes split at exactly the six ASCII spaces
    spaces = len(raw) - len(raw.translate(None, _SPACE))
    symbols = len(raw) - len(raw.translate(None, _SYMBOLS))
    lines = [line for line in raw.split(b"\n") if line.strip(_SPACE)]
    return len(words), len(text) - spaces, symbols, len(lines) - len(set(lines)), _repeated(words)


def _repeated(words: list[bytes]) -> int:
    """Words that stand in a window of WINDOW words found at least twice."""
    windows = list(zip(*(words[k:] for k in range(WINDOW))))
    if len(set(windows)) == len(windows):
        return 0
    often = Counter(windows)
    covered, until = 0, 0
    for at, window in enumerate(windows):
        if often[window] > 1:
            covered += at + WINDOW - max(at, until)
            until = at + WINDOW
    return covered


def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = batch.column("text")
        cols = list(zip(*(counts(t.as_py()) for t in texts))) or [()] * len(COUNTS)
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), batch.column("host"), *(pa.array(c, pa.int64()) for c in cols)], ["doc_id", "host", *COUNTS]
        )


def measure(docs: DataFrame, host: str = "source") -> DataFrame:
    schema = "doc_id long, host string, " + ", ".join(f"{c} long" for c in COUNTS)
    return docs.select(F.col("doc_id").cast("long"), F.col(host).cast("string").alias("host"), "text").mapInArrow(_measure, schema)


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


#: Rules that count against a host but do not remove a document by themselves.
RULES = {
    "symbols": lambda: 10 * F.col("n_symbols") > F.col("n_words"),
    "short_words": lambda: F.col("word_chars") < 3 * F.col("n_words"),
    "long_words": lambda: F.col("word_chars") > 12 * F.col("n_words"),
    "dup_lines": lambda: F.col("n_dup_lines") > 10,
}


def failed() -> Column:
    any_rule = base_failed()
    for rule in RULES.values():
        any_rule = any_rule | rule()
    return any_rule


def host_verdicts(measured: DataFrame, limit: float = HOST_LIMIT) -> DataFrame:
    """host, docs, failures, host_rate (posterior mean) and host_ok."""
    hosts = (
        measured.where(F.col("host").isNotNull())
        .groupBy("host")
        .agg(F.count(F.lit(1)).alias("docs"), F.sum(failed().cast("long")).alias("failures"))
    )
    rate = F.col("failures") / F.col("docs")
    prior = hosts.agg(F.avg(rate).alias("m"), F.var_pop(rate).alias("v"))  # one row
    spread = F.col("m") * (1 - F.col("m"))
    # hosts that agree, or differ as much as coins of one toss, say nothing: the weight of one document
    strength = F.when((F.col("v") > 1e-12) & (F.col("v") < spread), spread / F.col("v") - 1).otherwise(F.lit(1.0))
    fitted = prior.select("m", strength.alias("strength"))
    posterior = (F.col("failures") + F.col("m") * F.col("strength")) / (F.col("docs") + F.col("strength"))
    return hosts.join(F.broadcast(fitted)).select("host", "docs", "failures", posterior.alias("host_rate"), (posterior <= limit).alias("host_ok"))


def judge(docs: DataFrame, host: str = "source", limit: float = HOST_LIMIT) -> DataFrame:
    """doc_id, the counts, base_failed, kept, host_rate and host_ok of every document."""
    measured = scratch.materialize(measure(docs, host), "quality")
    # a table of its own: Spark sees its size before it shuffles, and may split a very large host
    verdicts = scratch.materialize(host_verdicts(measured, limit).select("host", "host_rate", "host_ok"), "hosts")
    kept = ~base_failed() & F.coalesce("host_ok", F.lit(True))
    return measured.join(verdicts, "host", "left").select(
        "doc_id", *COUNTS, base_failed().alias("base_failed"), kept.alias("kept"), "host_rate", F.coalesce("host_ok", F.lit(True)).alias("host_ok")
    )


ORACLE_SQL = rf"""
WITH w AS (
  SELECT doc_id, source, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
win AS (
  SELECT doc_id, i, list_aggregate(ws[i : i + {WINDOW - 1}], 'string_agg', ' ') AS g
  FROM w, unnest(generate_series(1, len(ws) - {WINDOW - 1})) AS s(i)),
rep AS (
  SELECT doc_id, count(DISTINCT p) AS n_repeat_words
  FROM (SELECT doc_id, unnest(generate_series(i, i + {WINDOW - 1})) AS p
        FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM win) WHERE n > 1)
  GROUP BY doc_id),
dup AS (
  SELECT doc_id, count(*) - count(DISTINCT l) AS n_dup_lines
  FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM w) WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY doc_id),
c AS (
  SELECT doc_id, source, len(ws) AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS word_chars,
         length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g')) AS n_symbols, coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words
  FROM w LEFT JOIN rep USING (doc_id) LEFT JOIN dup USING (doc_id)),
f AS (
  SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words AS base_failed FROM c),
h AS (
  SELECT source, count(*) AS docs,
         sum((base_failed OR 10 * n_symbols > n_words OR word_chars < 3 * n_words OR word_chars > 12 * n_words OR n_dup_lines > 10)::INT) AS failures
  FROM f WHERE source IS NOT NULL GROUP BY source),
p AS (
  SELECT m, CASE WHEN v > 1e-12 AND v < m * (1 - m) THEN m * (1 - m) / v - 1 ELSE 1.0 END AS strength
  FROM (SELECT avg(failures / docs) AS m, var_pop(failures / docs) AS v FROM h)),
q AS (SELECT source, (failures + m * strength) / (docs + strength) AS host_rate FROM h, p)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
       n_repeat_words::BIGINT AS n_repeat_words, base_failed, NOT base_failed AND coalesce(host_rate <= {HOST_LIMIT}, true) AS kept,
       round(host_rate, 6) AS host_rate, coalesce(host_rate <= {HOST_LIMIT}, true) AS host_ok
FROM f LEFT JOIN q USING (source)"""
