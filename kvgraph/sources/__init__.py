"""Readers and writers of tables and edge lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def scan_table(spark: SparkSession, folder: str, name: str, columns: list[str] | None = None, pred: str | None = None) -> DataFrame:
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    df = df.where(pred) if pred else df
    return df.select(*columns) if columns else df


def read_any(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    reader = spark.read.format(fmt).schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


def from_rows(spark: SparkSession, rows: list[tuple], schema: str = "k long, v long") -> DataFrame:
    return spark.createDataFrame(rows, schema)


def export_edges(links: DataFrame, path: str, fmt: str = "csv") -> None:
    writer = links.select("k", "v").write.format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def write_by_type(links: DataFrame, path: str, column: str = "type") -> None:
    links.write.partitionBy(column).parquet(path)


def register_views(graph, names: list[str]) -> None:
    """Links as views link_<name>, for plain SQL."""
    for n in names:
        graph.link(n).createOrReplaceTempView("link_" + n.replace(".", "_"))
