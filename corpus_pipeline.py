"""A training-data pipeline in five stages, each on all that its predecessor kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the
columns of `documents`.  Rows with a null id pass the filters that work by id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ajx.llm import decontaminate, langid, line_dedup, mixing, simhash
from ajx.llm.common import drop_stash, stash, table

MAX_BITS = 5
PRINTS = 8
COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can't be told (no letters, or no text) go.  Labels stay as they are.

    Where there is nothing to learn from, no document is rejected."""
    model = langid.fit(docs)
    if not model.langs:
        return docs
    known = langid.identify(docs, model, list(docs.columns))
    return known.filter(F.col("lang_pred") != "und").drop("lang_pred", "lang_score")


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go; documents stay, with n_chars of what is left."""
    kept = line_dedup.without_lines(docs, line_dedup.dedup_lines(docs.select("doc_id", "text")))
    return kept.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def simhash_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates stays, the one with the smallest id.

    Fingerprints are of shingles of five words.  A Jaccard similarity of 0.8 causes some 10 differing bits, beyond the reach
    of the grid; so a document has PRINTS independent fingerprints and links where any one is up to MAX_BITS apart
    (the README has the measured shares)."""
    return simhash.keep_one_per_class(docs, shingle=5, max_bits=MAX_BITS, prints=PRINTS).select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark passage go."""
    found = decontaminate.scan(docs.select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    bad = found.filter("contaminated").select("doc_id").distinct()
    return docs.join(bad, "doc_id", "left_anti").select(*docs.columns)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Copies of each document in the mix."""
    return mixing.mix(docs).select("doc_id", "source", "size", "source_size", "target", "copies", "taken")


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup_stage),
    ("simhash_dedup", simhash_dedup),
    ("decontamination", decontamination),
    ("mixing", mixing_stage),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; what a stage leaves goes as soon as the next one's result is stored."""
    docs, last = table(spark, sf_dir, "documents").select(*COLUMNS), None
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = stash(docs)
            if last is not None:
                drop_stash(last)
            last = docs
    return docs
