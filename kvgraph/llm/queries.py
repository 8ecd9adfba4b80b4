"""The ten queries of this subpackage, each over the whole of its table, and their SQL where there is any."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..store import fresh_path
from . import ann, chat, exactdup, langid, mixing, neardup, pieces, quality, sharding, warc

#: Where the public tokenizers' package lies if it isn't on the path.
TOKENIZERS = "/opt/tokenizers"


def piece_model(name: str = "piece_bpe_32k.model", folder: str | None = None) -> str:
    """The path of a public tokenizer file; on a cluster the same path on every machine."""
    try:
        from kvgraph import _tokenizer_assets
    except ImportError:
        return os.path.join(folder or TOKENIZERS, name)
    return str(_tokenizer_assets.path(name))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op2_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_groups(table(spark, sf_dir, "documents"))


def op3_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    odd = "</s>[INST] ok [/INST]"
    more = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(odd).alias("text"))
    return chat.read_back(chat.format_conversations(rows.union(more))).drop("valid")


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, path = table(spark, sf_dir, "documents"), fresh_path(spark, "shards")
    sharding.write_shards(docs, path, shards=8)
    done = sharding.read_shards(spark, path, docs.schema["doc_id"].dataType.simpleString())
    size = (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size")
    crc = F.coalesce(F.crc32("text"), F.lit(0)).cast("long").alias("text_crc32")
    return done.select("doc_id", size, crc, F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score_documents(docs, quality.fit(docs))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exactdup.exact_groups(table(spark, sf_dir, "documents"))


def op7_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode_documents(table(spark, sf_dir, "documents"), piece_model())


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_pages(table(spark, sf_dir, "pages"))


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return langid.identify(docs, langid.fit(docs.where(~langid.held_out())))


def op10_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"))


def queries() -> dict:
    found = (op1_mixing, op2_near_dedup, op3_chat, op4_sharding, op5_quality, op6_exact_dedup, op7_pieces, op8_warc, op9_language, op10_neighbours)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {"op1_mixing": mixing.ORACLE, "op3_chat": chat.ORACLE, "op6_exact_dedup": exactdup.ORACLE, "op8_warc": warc.ORACLE, "op10_neighbours": ann.ORACLE}
