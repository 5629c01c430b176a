"""Five stages from raw documents to packed training sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from setsim.llm import mixing, nearcopies, packing, phrases, toxicity
from setsim.llm.common import drop_staged, stage, staged, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the fitted grammar does not call toxic. Null and empty texts stay; labels of documents that are
    not there, null labels and null ids teach nothing; without labels the built-in lists decide."""
    return toxicity.keep_clean(docs, toxicity.train(docs, table(spark, sf_dir, "labels", "doc_id", "toxic")))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the one with the smallest id, of each class of near copies: five-word shingles, jaccard 0.8 or
    more, found by operator 3's index and completed by shingle prefixes. Wordless and null texts are one class; rows
    with one id stay or go together; rows without an id stay."""
    return nearcopies.keep_first(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without passages that an earlier document has. Null texts stay null, a text may become empty;
    rows without an id count as one document after all others."""
    return phrases.without_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them; a null source is a source, the last one. Documents without
    words are taken as their rank says. Columns of any name stay as they are."""
    column = "repeats"
    while column in docs.columns:
        column += "_"
    mixed = mixing.mix(docs, column=column).where(F.col(column) > 0)
    return mixed.withColumn(column, F.explode(F.sequence(F.lit(1), F.col(column).cast("int")))).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of 1024 tokens; a null or empty text is its end token alone."""
    return packing.pack(docs, keep_ids=False).drop("ids")


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash", drop_copies),
    ("phrases", cut_repeats),
    ("mixing", mix_sources),
    ("packing", pack),
]

#: Hashes, automata and a fitted model have no SQL form; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in turn, each written and read again; what a stage has staged goes once its result is written."""
    docs, mark = table(spark, sf_dir, "documents"), staged()
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), f"pipeline-{name}")
        drop_staged(spark, mark, docs)
    return STAGES[-1][1](spark, docs, sf_dir)
