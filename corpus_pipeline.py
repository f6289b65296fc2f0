"""The corpus pipeline: documents in, packed training bins out.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes
each result as Parquet to the shared folder and rereads it as the next stage's
documents.  All stages but the last return the columns of ``documents``.

1. language ID: documents without a recognisable language go.  A document in
   two languages is kept, whatever its score; where no row is labelled, every
   document with a letter is.
2. line dedup: lines that at least ten documents share lose all their copies.
3. near duplicates: one document of each group of Jaccard-linked ones stays.
4. mixing: sources are read to temperature weights.  No document is dropped;
   documents of sources below their weight are repeated.
5. packing: best-fit bins with source and duplicate conflicts.

Every stage takes nulls in any column, texts of any length, repeated rows and
ids, an empty table (which stays empty) and further columns, whatever their
names (which it drops: ``COLUMNS`` are returned).  What each does with them is
stated in its docstring.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from superstep import scratch
from superstep.llm import jaccard_join, language_id, line_dedup, mixing, packing

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _documents(docs: DataFrame) -> DataFrame:
    return docs.select(*COLUMNS)


def keep_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a language is found.

    A text without a letter (null and empty ones too) goes; ties of languages keep the document, as any language does;
    repeated rows are judged each for itself; a null id or source changes nothing.
    """
    model = language_id.fit(docs)
    if not model.languages:
        return _documents(docs.where(language_id.has_letter(F.col("text"))))
    return _documents(language_id.predict(_documents(docs), model).where(F.col("lang_pred") != language_id.UNKNOWN))


def drop_common_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, without the lines that ten documents share; ``n_chars`` follows the text.

    A null text stays null; a text that loses all lines becomes empty; rows that agree in id and text are one document
    and lose the same lines, a null id being an id like others.
    """
    kept = line_dedup.apply(_documents(docs), line_dedup.drop_common(docs))
    text = F.when(F.col("n_dropped") == 0, F.col("text")).otherwise(F.col("kept_text"))
    return _documents(kept.withColumn("text", text).withColumn("n_chars", F.length("text").cast("long")))


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: of its smallest id, and of that the text with the smallest hash.

    Texts without a word and rows without an id have no copies and stay, repeated or not; the texts of one id are judged
    each by its own group; of repeated rows one stays.
    """
    return _documents(jaccard_join.keep_one(_documents(docs)))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document at least once, those of sources below their weight more often.

    A null source is a source; null texts have no tokens and are read with their block; repeated rows share their fate.
    """
    return _documents(mixing.mix(_documents(docs)))


def pack_bins(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every piece of every document with its bin: the columns of ``packing.RESULT``.

    A null text is an empty piece; equal lengths are placed in the order of ids, null first; copies never share a bin.
    """
    return packing.best_fit(docs)


STAGES = [
    ("language_id", keep_languages),
    ("line_dedup", drop_common_lines),
    ("jaccard_join", keep_one_of_near_copies),
    ("temperature_mixing", mix_sources),
    ("best_fit_packing", pack_bins),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = scratch.materialize(stage(spark, docs, sf_dir), f"pipeline-{name}", "snappy")
    return docs


#: A trained model and a packing search are not SQL; tests hold each stage against brute force.
ORACLE_SQL = None
