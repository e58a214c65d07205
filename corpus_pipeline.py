"""The corpus pipeline: toxicity, line de-duplication, near-duplicate documents, mixing, tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next one's
``docs``.  All but the last return the columns of ``docs``.  Defined results for nulls, empty tables, repeated rows and extra
columns are those of the operators in ``hubwalk.llm``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hubwalk.llm import bpe, linededup, mixing, neardup, toxicity
from hubwalk.llm.common import saved, table
from hubwalk.llm.queries import vocabulary


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the learned lexicon does not call toxic."""
    return toxicity.accepted(docs, toxicity.learned(docs, table(spark, sf_dir, "labels")))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines of recurring templates; ``n_chars`` follows the text."""
    out = linededup.clean(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("__n_dropped") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(*docs.columns)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates."""
    return neardup.representatives(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the target weights take, each as often as they take it."""
    return mixing.mixed(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document, their number and the digests of ids and decoded text."""
    return bpe.round_trip(docs, vocabulary("byte_bpe_50k.json"), keep=tuple(c for c in ("doc_id", "lang", "source") if c in docs.columns), with_ids=True)


STAGES = [("toxicity", reject_toxic), ("line_dedup", drop_lines), ("near_dedup", one_of_each), ("mixing", mix), ("bpe", tokens)]

#: Three stages have no SQL form; the pipeline is tested stage by stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = saved(docs, f"stage-{name}")
    return docs
