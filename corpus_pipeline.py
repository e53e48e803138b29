"""A training-data pipeline of four stages; each takes (spark, docs, sf_dir) and its result is the next one's docs."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from hazejoin.llm import linededup, packing, quality, simhash
from hazejoin.llm.common import shared_dir


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts, with all their columns.

    Null and empty texts are scored like any other; each row is judged by its own text, also where ids are null or
    repeat; an empty table gives an empty one.
    """
    return quality.accepted(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that repeat an earlier one, by (doc_id, line); their n_chars follow.

    All rows stay: a document of such lines only keeps an empty text, a null text stays null. Rows that repeat a
    doc_id have lines of their own, and rows without an id come first; an empty table gives an empty one.
    """
    return linededup.drop_repeated_lines(docs)


def keep_one(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents alike in 0.8 or more of their five-word shingles the one with the smallest id.

    Empty, blank and null texts are one group. Rows without an id count as larger than all ids; of rows that repeat an
    id and its text one stays; an empty table gives an empty one.
    """
    return simhash.first_copies(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences of at most 2048 ids; one row per piece of a document.

    A null or empty text is the end id alone; each row is a document, also where ids are null or repeat; an empty table
    gives an empty one.
    """
    from hazejoin import _tokenizer_assets

    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("quality classifier", keep_good), ("line dedup", drop_lines), ("simhash near-dedup", keep_one), ("best-fit packing", pack)]

#: SQL has no form for the classifier or the tokenizer; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each stage's rows are written in the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    root = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for i, (_, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{root}/{i}")
        docs = spark.read.schema(out.schema).parquet(f"{root}/{i}")
    return docs


def queries() -> dict:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {} if ORACLE_SQL is None else {"pipeline": ORACLE_SQL}
