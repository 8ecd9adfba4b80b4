"""Shared pieces: the shared working folder, staged tables, distributed prefix sums, components."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..store import fresh_path, stage

#: Words are runs of characters other than ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def range_prefix(df: DataFrame, order: list[Column], sums: dict[str, str], rank: str | None = None, name: str = "range") -> DataFrame:
    """Add running totals (inclusive) of columns over a global order, without one task seeing all rows.

    sums maps a new column to the summed column; rank names a 0-based global position. Rows are
    range-partitioned by the order and staged with their partition number; totals per partition (one row
    each) give the offsets, and each partition sums on its own. A key of many equal rows is split as long
    as the order ends in something that tells rows apart. Ties of the whole order get some order.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = stage(df.repartitionByRange(n, *order).withColumn("__pid", F.spark_partition_id()), name)
    parts = dealt.groupBy("__pid").agg(F.count(F.lit(1)).alias("__n"), *(F.sum(c).alias(f"__t_{k}") for k, c in sums.items()))
    before = Window.orderBy("__pid").rowsBetween(Window.unboundedPreceding, -1)  # one row per range partition
    offsets = parts.select(
        "__pid",
        F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__on"),
        *(F.coalesce(F.sum(f"__t_{k}").over(before), F.lit(0)).alias(f"__o_{k}") for k in sums),
    )
    own = Window.partitionBy("__pid").orderBy(*order)
    out = dealt.join(F.broadcast(offsets), "__pid")
    out = out.withColumn("__rn", F.row_number().over(own))
    upto = own.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    for k, c in sums.items():
        out = out.withColumn(k, F.col(f"__o_{k}") + F.sum(c).over(upto))
    if rank:
        out = out.withColumn(rank, F.col("__on") + F.col("__rn") - 1)
    return out.drop("__pid", "__on", "__rn", *(f"__o_{k}" for k in sums))


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Connected components of an undirected edge list: (node, label), label the least node reached.

    Alternates linking every node's larger neighbours to its least one, and its smaller ones likewise, until
    the edges stand still. Every round is staged; only two numbers a round reach the driver. Nodes without
    edges are absent.
    """
    spark = edges.sparkSession
    now = stage(edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).distinct(), "edges")
    mark = lambda e: tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first())
    seen = mark(now)
    for _ in range(max_rounds):
        if not seen[0]:
            break
        both = now.select(F.col("hi").alias("x"), F.col("lo").alias("y")).union(now.select("lo", "hi"))
        least = both.groupBy("x").agg(F.least(F.min("y"), F.col("x")).alias("m"))
        large = both.where("y > x").join(least, "x").select(F.col("y").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").distinct()
        large = stage(large, "large")
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi").select(F.when(F.col("lo") == F.col("m"), F.col("hi")).otherwise(F.col("lo")).alias("hi"), F.col("m").alias("lo"))
        now = stage(small.where("hi <> lo").distinct(), "small")
        then, seen = seen, mark(now)
        if seen == then:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("label")).union(now.select("lo", "lo").distinct())
