"""From raw documents to token ids: the operators of ``patternmine.llm`` in a row.

Each stage takes (spark, docs, sf_dir) and works on every row that its
predecessor kept.  ``run`` writes each stage's result as Parquet and reads it
again, so a lost executor never costs more than one stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from patternmine.llm import jaccard, language, line_dedup, mixing, viterbi
from patternmine.llm.util import cut, drop_all_but_last, tables_so_far
from patternmine.sources.readers import load


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is not decided, or that have none, go."""
    return language.accepted_documents(docs)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later occurrences of three-line windows go; so do documents of which nothing is left."""
    return line_dedup.dedup_documents(docs)


def join_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by five-word shingles at 0.8, the row of least id stays."""
    return jaccard.first_of_each(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources brought to their target weights, in the order of the schedule; a document may come twice or in part."""
    return mixing.mix_documents(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text of the mix."""
    return viterbi.encode_documents(docs)


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", dedup_lines),
    ("near_duplicates", join_near_duplicates),
    ("source_mix", mix_sources),
    ("sentencepiece", encode),
]

#: SQL cannot express the text model, the schedule or the search; tests compare with brute force
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        mark = tables_so_far()
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = cut(docs)
            # what the stage stored on its way, and the stage before, are not read again
            drop_all_but_last(spark, max(0, mark - 1) if k else mark)
    return docs
