"""The corpus pipeline: language, repeated lines, near copies, benchmark leaks, tokens.

Each stage works on all that the one before kept; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coverjoin.llm import bpe, decontam, jaccard, langid, linededup
from coverjoin.llm.common import drop_stage, dropping, stage, table
from coverjoin.llm.queries import vocabulary


def identified(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language (no text, no letter) go."""
    return langid.keep_identified(docs, langid.sample(docs))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go; the document stays with what is left of it, unless that is nothing."""
    out = linededup.dedup_lines(docs, drop_emptied=True)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return jaccard.first_of_each(docs)


def leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of what is kept."""
    return bpe.encode_documents(docs, vocabulary())


STAGES = [("language", identified), ("lines", lines), ("jaccard", copies), ("decontamination", leaks), ("bpe", tokens)]
#: No SQL expresses these stages; tests hold each against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, function in STAGES[:-1]:
        with dropping() as keep:  # what the stage made for itself
            made = keep(stage(function(spark, docs, sf_dir), name))
        if name != STAGES[0][0]:
            drop_stage(docs)
        docs = made
    return STAGES[-1][1](spark, docs, sf_dir)
