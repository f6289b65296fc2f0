"""Mixing sources to target weights by temperature.

The weight of a source is its token share to a power, normalised.  Power 1 is
the corpus as it is, power 0 all sources alike.  ``solve`` finds the power by
repeated section of [0, 1]: each round evaluates a grid of powers in one
aggregate over the (pre-aggregated) source totals and keeps the cell in which
the target is crossed.  The target is an entropy of the weights, or a limit on
how many times the smallest source may be repeated against the largest.

``plan`` realises the weights under a token budget.  Documents fall into
``BLOCKS`` blocks of their source by a hash of their id.  Every pass over a
source visits the blocks in an order of its own (a hash of seed, source, pass
and block): whole passes first, then one more until the budget is spent.  Of
the block that crosses the budget, the documents whose hash is below the
remaining share are taken.  The plan has one row for each source and block,
whatever the number of documents, with the block's place in each pass.
``apply`` brings it to the documents: as a broadcast where it has at most
``BROADCAST_PLACES`` places, so that no text is shuffled; beyond that by a
shuffle on source and block, so that a source with a third of all rows is
spread over its blocks.

The default budget is the largest under which no document is dropped: the
source that needs the fewest repetitions is read exactly once.

All of it is DataFrame functions; hashes are digits of MD5, so that plain SQL
can tell the same blocks and orders.  Defined results: a null text has no tokens
and goes with its block; a null source is a source of its own; sources without
tokens are read once; repeated rows share their fate; a text of any length is
one document of its block; ties of order go to the lower block; an empty table
gives an empty result; other columns pass through whatever their name, save
those named in ``RESULT``.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .. import scratch

BLOCKS = 256
GRID = 64
_HAIR = 1e-9
ROUNDS = 7
SEED = 17
#: Times that the most repeated source may be read for each time of the least repeated one.
MAX_REPETITION = 1.5
#: Places of a plan that is sent to every executor.
BROADCAST_PLACES = 1_000_000
RESULT = ("copy", "block", "place")


def tokens_of(text: Column) -> Column:
    """Byte-level tokens: the UTF-8 bytes and an end token."""
    return F.when(text.isNull(), F.lit(0)).otherwise(F.octet_length(text) + 1).cast("long")


def _source() -> Column:
    return F.coalesce(F.concat(F.lit("s:"), F.col("source").cast("string")), F.lit("null"))


def _tokens(docs: DataFrame, tokens: str | None) -> Column:
    return F.coalesce(F.col(tokens), F.lit(0)).cast("long") if tokens else tokens_of(F.col("text"))


def _digits(*parts: Column, first: int = 1) -> Column:
    """Seven hexadecimal digits, as a number, of the MD5 of the parts (``-`` for a null)."""
    key = F.concat_ws(":", *[F.coalesce(p.cast("string"), F.lit("-")) for p in parts])
    return F.conv(F.substring(F.md5(key.cast("binary")), first, 7), 16, 10).cast("long")


def _block(tokens: Column) -> Column:
    """By id and length: rows without an id are spread too."""
    return (_digits(F.lit(SEED), F.col("doc_id"), tokens) % BLOCKS).cast("int")


def _share_of_document(tokens: Column) -> Column:
    """A number in [0, 1) that is independent of the block."""
    return _digits(F.lit(SEED), F.col("doc_id"), tokens, first=8) / float(1 << 28)


def block_totals(docs: DataFrame, tokens: str | None = None) -> DataFrame:
    """_source, block, documents and tokens; ``tokens`` names a column of counts, else texts are measured."""
    size = _tokens(docs, tokens)
    keyed = docs.select(_source().alias("_source"), _block(size).alias("block"), size.alias("t"))
    return keyed.groupBy("_source", "block").agg(F.count(F.lit(1)).alias("docs"), F.sum("t").alias("tokens"))


def _entropy(power: float) -> Column:
    """Entropy in nats of the weights at a power, over rows of ``share``."""
    w = F.pow("share", F.lit(power))
    return (F.log(F.sum(w)) - F.sum(w * F.lit(power) * F.log("share")) / F.sum(w)).alias(f"p{power!r}")


def _repetition(power: float) -> Column:
    """Repetitions of the smallest source for one of the largest."""
    return F.pow(F.max("share") / F.min("share"), F.lit(1 - power)).alias(f"p{power!r}")


def solve(sources: DataFrame, entropy: float | None = None, max_repetition: float | None = MAX_REPETITION) -> float:
    """The largest power whose weights have at least the entropy, or the smallest that keeps to the limit.

    ``sources`` has a row with ``share`` > 0 for each source.  Both measures fall as the power grows.
    """
    if (entropy is None) == (max_repetition is None):
        raise ValueError("name one target")
    measure, target = (_entropy, entropy) if entropy is not None else (_repetition, max_repetition)
    meets = (lambda v: v >= target) if entropy is not None else (lambda v: v <= target)
    low, high = 0.0, 1.0
    for _ in range(ROUNDS):
        grid = [low + (high - low) * k / GRID for k in range(GRID + 1)]
        values = list(sources.agg(*[measure(p) for p in grid]).first())  # one row of GRID + 1 numbers
        if values[0] is None:
            return 1.0
        fit = [meets(v) for v in values]
        if entropy is not None:  # true up to some power
            if not fit[0]:
                return low
            k = max(i for i, f in enumerate(fit) if f)
            if k == GRID:
                return high
            low, high = grid[k], grid[k + 1]
        else:  # true from some power on
            k = min((i for i, f in enumerate(fit) if f), default=GRID)
            if k == 0:
                return low
            low, high = grid[k - 1], grid[k]
        if high - low < 1e-12:
            break
    return low if entropy is not None else high


def weigh(sources: DataFrame, power: float) -> DataFrame:
    """``sources`` with ``weight``."""
    total = sources.agg(F.sum(F.pow("share", F.lit(power)))).first()[0]
    return sources.withColumn("weight", F.pow("share", F.lit(power)) / F.lit(total or 1.0))


def plan(
    docs: DataFrame,
    entropy: float | None = None,
    max_repetition: float | None = MAX_REPETITION,
    budget: int | None = None,
    tokens: str | None = None,
) -> DataFrame:
    """For each source and block: ``passes`` whole passes, and the ``share`` of its documents in one pass more.

    ``places`` holds the block's position in the permutation of each of these passes, ``place`` the last of them.
    """
    blocks = scratch.materialize(block_totals(docs, tokens), "blocks")
    everything = float(blocks.agg(F.sum("tokens")).first()[0] or 0)
    totals = blocks.groupBy("_source").agg(F.sum("tokens").alias("source_tokens")).where(F.col("source_tokens") > 0)
    shares = scratch.materialize(totals.withColumn("share", F.col("source_tokens") / F.lit(everything)), "shares")
    weighed = weigh(shares, solve(shares, entropy, max_repetition))
    if budget is None:
        budget = weighed.agg(F.max(F.col("source_tokens") / F.col("weight"))).first()[0] or 0.0
    repetition = F.lit(float(budget)) * F.col("weight") / F.col("source_tokens")
    repeated = weighed.withColumn("repetition", repetition)
    # a hair above or below a whole number is rounding
    repeated = repeated.withColumn("passes", F.floor(F.col("repetition") + _HAIR).cast("int"))
    beyond = F.col("repetition") - F.col("passes")
    repeated = repeated.withColumn("_rest", F.when(beyond > _HAIR, beyond * F.col("source_tokens")).otherwise(F.lit(0.0)))
    passed = (
        blocks.join(repeated.select("_source", "weight", "repetition", "passes", "_rest"), "_source", "left")
        .na.fill({"passes": 1, "_rest": 0.0})
        .withColumn("pass", F.explode(F.sequence(F.lit(1), F.col("passes") + 1)))
    )
    ranked = F.md5(F.concat_ws(":", F.lit(str(SEED)), "_source", F.col("pass").cast("string"), F.col("block").cast("string")).cast("binary"))
    window = Window.partitionBy("_source", "pass").orderBy("_order", "block")  # at most BLOCKS rows
    before = F.coalesce(F.sum("tokens").over(window.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = passed.withColumn("_order", ranked).withColumn("place", F.row_number().over(window)).withColumn("_before", before)
    left = F.least(F.lit(1.0), F.greatest(F.lit(0.0), (F.col("_rest") - F.col("_before")) / F.col("tokens")))
    last = F.col("pass") > F.col("passes")
    return placed.groupBy("_source", "block").agg(
        F.transform(F.sort_array(F.collect_list(F.struct("pass", "place"))), lambda x: x["place"]).alias("places"),
        F.max(F.when(last, F.col("place"))).alias("place"),
        F.max("passes").alias("passes"),
        F.max(F.when(last & (F.col("tokens") > 0), left).otherwise(F.lit(0.0))).alias("share"),
        F.max("weight").alias("weight"),
        F.max("repetition").alias("repetition"),
    )


def apply(docs: DataFrame, planned: DataFrame, tokens: str | None = None) -> DataFrame:
    """``docs``, each row as often as the plan reads it, with ``copy``, ``block`` and ``place``.

    ``copy`` is the pass that reads the row, and ``place`` the position of its block in that pass.
    """
    carried = [c for c in docs.columns if c not in RESULT]
    size = _tokens(docs, tokens)
    keyed = docs.select(
        *[F.col(f"`{c}`").alias(f"_in_{k}") for k, c in enumerate(carried)],
        _source().alias("_of_source"),
        _block(size).alias("_of_block"),
        _share_of_document(size).alias("_u"),
    )
    planned = scratch.materialize(planned, "plan")
    steps = planned.select(F.col("_source").alias("_plan_source"), F.col("block").alias("_plan_block"), "places", "passes", "share")
    if (planned.agg(F.sum(F.size("places"))).first()[0] or 0) <= BROADCAST_PLACES:
        steps = F.broadcast(steps)
    rows = keyed.join(steps, (F.col("_of_source") == F.col("_plan_source")) & (F.col("_of_block") == F.col("_plan_block")))
    taken = F.when(F.col("_u") < F.col("share"), F.col("places")).otherwise(F.slice("places", F.lit(1), F.col("passes")))
    read = rows.select(*[f"_in_{k}" for k in range(len(carried))], "_of_block", F.posexplode(taken).alias("_pass", "_place"))
    return read.select(
        *[F.col(f"_in_{k}").alias(c) for k, c in enumerate(carried)],
        (F.col("_pass") + 1).alias("copy"),
        F.col("_of_block").alias("block"),
        F.col("_place").alias("place"),
    )


def mix(
    docs: DataFrame,
    entropy: float | None = None,
    max_repetition: float | None = MAX_REPETITION,
    budget: int | None = None,
    tokens: str | None = None,
) -> DataFrame:
    return apply(docs, plan(docs, entropy, max_repetition, budget, tokens), tokens)


def most_entropy(n: int) -> float:
    """The entropy of n sources alike, the largest that can be asked for."""
    return math.log(n) if n > 0 else 0.0


#: The plan and the copies with the default settings; the power has a closed form for a limit on repetition.
ORACLE_SQL = f"""
WITH t AS (
  SELECT doc_id, source, CASE WHEN text IS NULL THEN 0 ELSE strlen(text) + 1 END::BIGINT AS n_tokens,
         coalesce('s:' || source, 'null') AS s FROM documents),
h AS (SELECT *, md5('{SEED}:' || coalesce(doc_id::VARCHAR, '-') || ':' || n_tokens::VARCHAR) AS m FROM t),
d AS (
  SELECT *, (('0x' || m[1:7])::BIGINT % {BLOCKS})::INT AS block, ('0x' || m[8:14])::BIGINT / {float(1 << 28)!r} AS u FROM h),
b AS (SELECT s, block, sum(n_tokens)::BIGINT AS tokens FROM d GROUP BY ALL),
w AS (
  SELECT s, sum(tokens)::DOUBLE AS size FROM b GROUP BY s HAVING sum(tokens) > 0),
e AS (
  SELECT sum(size) AS total, CASE WHEN max(size) / min(size) <= {MAX_REPETITION} THEN 0.0
         ELSE 1 - ln({MAX_REPETITION}) / ln(max(size) / min(size)) END AS power FROM w),
g AS (SELECT s, size, pow(size / total, power) AS v FROM w, e),
r AS (SELECT s, size, v / size * (SELECT max(size / v) FROM g) AS repetition FROM g),
q AS (SELECT *, floor(repetition + {_HAIR})::INT AS passes FROM r),
p AS (
  SELECT b.*, coalesce(passes, 1) AS passes, CASE WHEN repetition - passes > {_HAIR} THEN (repetition - passes) * size ELSE 0 END AS rest
  FROM b LEFT JOIN q USING (s)),
o AS (
  SELECT *, row_number() OVER v AS place, coalesce(sum(tokens) OVER (v ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM (SELECT p.*, unnest(generate_series(1, passes + 1)) AS pass FROM p)
  WINDOW v AS (PARTITION BY s, pass ORDER BY md5('{SEED}:' || s || ':' || pass::VARCHAR || ':' || block::VARCHAR), block))
SELECT doc_id, source, n_tokens, pass::INT AS copy, block, place::INT AS place FROM d JOIN o USING (s, block)
WHERE pass <= passes OR u < CASE WHEN tokens > 0 THEN least(1, greatest(0, (rest - before) / tokens)) ELSE 0 END"""
