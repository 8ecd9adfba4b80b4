"""A training-corpus pipeline of five stages over the documents table; every stage is written and read again.

Documents in an unrecognisable language go; of exact copies one stays; of near copies one stays; sources are
mixed to their target weights; what is left is encoded into pieces and decoded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from kvgraph.llm import queries as q
from kvgraph.llm.common import stage
from kvgraph.llm.exactdup import exact_dedup
from kvgraph.llm.langid import keep_recognised
from kvgraph.llm.mixing import apply_mix, mix
from kvgraph.llm.neardup import near_dedup
from kvgraph.llm.pieces import encode_documents


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that the model, learned from the labelled ones, recognises.

    Null texts and texts without a letter go, as do scores below 0.4; repeated rows are judged one by one; without a
    labelled document nothing is recognised; an empty table stays empty; all columns come out as they came.
    """
    return keep_recognised(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each text (but for the case of A to Z): that with the largest id.

    Null texts count as empty; rows without an id stay only if no copy has one; of rows that share id and text one
    stays; an empty table stays empty; all columns come out as they came.
    """
    return exact_dedup(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of near copies: that with the least id, null last.

    Rows are told apart by numbers of their own, so null and repeated ids are like others; texts without a word all
    stay; an empty table stays empty; all columns come out as they came.
    """
    return near_dedup(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them, three times at most.

    Null sources are one source; texts without a word are never taken; repeated rows count each; an empty table stays
    empty; all columns come out as they came.
    """
    return apply_mix(docs, mix(docs))


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: a row a row.

    Null texts count as empty; an empty table gives no rows; other columns are left out.
    """
    return encode_documents(docs, q.piece_model())


STAGES = [("language", language), ("exact", exact), ("near", near), ("mixed", mixed), ("encoded", encoded)]

#: Language scores, signatures and pieces are beyond SQL; tests hold each stage against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
