"""A training corpus from raw documents, in five stages that each call one operator.

Language ID drops what it cannot read, line deduplication takes boilerplate lines out, near-duplicate search
keeps one document of each group of copies, mixing repeats or leaves out documents so that sources meet
their weights, and packing lays the token ids of the rest into training sequences.

Defined results: a null text, or one without a letter, has no language and goes in the first stage, as does every document if no
label can be learned from. A null source is a source of its own in line deduplication and mixing. Rows without a doc_id pass near-
duplicate search unchanged; of rows that repeat a doc_id and a text one stays, of equal or similar texts the least doc_id. Texts
are processed whole, however long. An empty table gives no rows in any stage. Columns beside doc_id, text, lang and source take no
part, whatever their names, and are carried up to packing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gapfill.llm import language, lines, mixing, packing, simhash
from gapfill.llm.common import staged, table

#: Documents whose language is less certain than this are rejected.
LEAST_LANGUAGE_SCORE = 0.3


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return language.identified(docs, language.fit(docs), LEAST_LANGUAGE_SCORE)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return lines.dedup_lines(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_distinct(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs)


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", dedup_lines),
    ("near_dedup", drop_near_duplicates),
    ("mix_sources", mix_sources),
    ("pack", pack),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = staged(docs, f"pipeline-{name}")
    return docs
