"""From raw documents to packed training windows, in five stages of the subpackage llm."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from capsule_engine.llm import mixing, near_copies, packing, rank_language, toxicity
from capsule_engine.llm._common import discard, released, stored, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model scores at 0.5 or more go. It is fitted on the labelled rows of the learning fold.

    Rows are judged one by one, so repeated rows and null ids stay or go alike; a null or empty text has the score of no
    word, which stays unless most labelled rows are toxic; without labels of both kinds nothing is told apart. Whole texts
    of any length are read; all columns go through.
    """
    texts, marks = toxicity.training_rows(docs, table(spark, sf_dir, "labels"), rank_language.id_remainder(F.col("l_id"), 5) != 0)
    model = toxicity.fit(texts, marks)
    del texts, marks
    released(spark)
    score = toxicity.scorer(spark, model)
    return docs.where(score(F.col("text")) < 0.5)


def drop_unknown_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text is like none of the learned languages go: those without a letter, null texts among them, and those
    that the nearest profile scores below rank_language.KNOWN (another script, strings of letters that are no prose).

    If no label is left to learn from, all stay. Rows are judged one by one: repeated rows and null ids stay or go alike.
    Ties between languages don't matter here. Whole texts of any length are read; all columns go through.
    """
    profiles = rank_language.learn(docs, rank_language.id_remainder(F.col("doc_id"), 3) != 1)
    if not profiles.names:
        return docs
    found = rank_language.identifier(spark, profiles)(F.col("text"))
    return docs.where((found["lang"] != rank_language.UNKNOWN) & (found["score"] >= rank_language.KNOWN))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (five-word shingles, Jaccard 0.8 or more) stays, the one with the least doc_id.

    Texts without words are copies of each other. Repeated rows are one group; of rows that share an id at most one stays;
    a group without any id keeps one row. Whole texts of any length are read; all columns go through.
    """
    return near_copies.deduplicated(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix takes it: not at all, or up to three times.

    A text without words is never taken; a null source is a source of its own, the last; a null id draws one fixed number;
    equal ranks are ordered by id and size; repeated rows are taken or left one by one. All columns go through.
    """
    return mixing.mixed(docs)


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents, packed into windows of 4096 tokens (see packing.pack for odd input)."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("language", drop_unknown_language),
    ("near-duplicates", drop_near_duplicates),
    ("mixing", mix_sources),
    ("packing", pack_windows),
]

#: Three stages are learned or hashed in ways that SQL can't express; tests hold the rows against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to `documents`; what each returns is written as Parquet and read again as the next one's input."""
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
        if before is not None:
            discard(before)
        before = docs
    packed = STAGES[-1][1](spark, docs, sf_dir)  # has its pieces written: the documents aren't read any more
    discard(docs)
    return packed
