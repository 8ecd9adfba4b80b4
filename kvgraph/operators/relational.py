"""Joins, aggregates and windows that users of the graph methods need around them."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..store import stage


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", hint: str | None = None) -> DataFrame:
    return left.join(right.hint(hint) if hint else right, on, how)


def cross(left: DataFrame, right: DataFrame, max_pairs: int = 10_000_000) -> DataFrame:
    """All pairs, refused beyond max_pairs; both sides are staged and counted first."""
    left, right = stage(left, "cross"), stage(right, "cross")
    n = left.count() * right.count()
    if n > max_pairs:
        raise ValueError(f"a product of {n} pairs; the guard is {max_pairs}")
    return left.crossJoin(right)


def range_join(points: DataFrame, intervals: DataFrame, point: str, lo: str, hi: str, width: int, by: list[str] | None = None) -> DataFrame:
    """Points within [lo, hi] of intervals, on numbers: an equi-join on bins of ``width``, then the exact test.

    An interval is in every bin that it touches; a width near the usual interval keeps that to two or so.
    """
    by = by or []
    bins = F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))
    binned = intervals.where(f"{lo} <= {hi}").withColumn("__bin", F.explode(bins))
    return points.withColumn("__bin", F.floor(F.col(point) / width)).join(binned, [*by, "__bin"]).where(f"{point} between {lo} and {hi}").drop("__bin")


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """Each left row with the value of the latest right row of the same key, not later than it (null: none).

    One union and one window per key: no pair of rows is made. Of right rows at one time the greatest value counts.
    """
    rows = left.withColumn("__v", F.lit(None).cast(right.schema[value].dataType)).withColumn("__s", F.lit(1))
    more = right.select(by, ts, F.col(value).alias("__v")).withColumn("__s", F.lit(0))
    w = Window.partitionBy(by).orderBy(ts, "__s", "__v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = rows.unionByName(more, allowMissingColumns=True).withColumn("__last", F.last("__v", ignorenulls=True).over(w))
    return both.where("__s = 1").withColumnRenamed("__last", f"{value}_before").drop("__v", "__s")


def lateral_top(left: DataFrame, right: DataFrame, key: str, other: str, order: list[Column], n: int) -> DataFrame:
    """Left rows, each with the first n right rows whose ``other`` is its ``key``: a correlated join, which the
    optimizer turns into a window that limits groups before the exchange. The two sides share no column name."""
    return left.lateralJoin(right.where(F.col(other) == F.col(key).outer()).orderBy(*order).limit(n))


def top_per_key(df: DataFrame, by: list[str], order: list[Column], n: int) -> DataFrame:
    """The first n rows of each key; Spark limits groups before the exchange."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= n)


def top(df: DataFrame, order: list[Column], n: int, offset: int = 0) -> DataFrame:
    """The n rows of a global order after the first ``offset``."""
    return df.orderBy(*order).offset(offset).limit(n) if offset else df.orderBy(*order).limit(n)


def combine(left: DataFrame, right: DataFrame, kind: str, every: bool = False) -> DataFrame:
    """Set operations by column name; ``every`` keeps repeated rows (multisets)."""
    right = right.select(*left.columns)
    if kind == "union":
        return left.union(right) if every else left.union(right).distinct()
    if kind == "intersect":
        return left.intersectAll(right) if every else left.intersect(right)
    if kind == "except":
        return left.exceptAll(right) if every else left.subtract(right)
    raise ValueError(f"no set operation {kind}")


def cube_sets(columns: list[str]) -> list[list[str]]:
    return [list(c) for n in range(len(columns), -1, -1) for c in combinations(columns, n)]


def rollup_sets(columns: list[str]) -> list[list[str]]:
    return [columns[:n] for n in range(len(columns), -1, -1)]


def group_sets(df: DataFrame, columns: list[str], sets: list[list[str]], **aggs: str) -> DataFrame:
    """Aggregates for several groupings at once; columns that a grouping leaves out are null, and grouping_id tells
    which those are."""
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *columns).agg(F.grouping_id().alias("grouping_id"), *(F.expr(e).alias(n) for n, e in aggs.items()))


def pivot(df: DataFrame, by: list[str], column: str, values: list[str], agg: str, empty=0) -> DataFrame:
    """A column for each of the given values (naming them saves a pass over the data)."""
    return df.groupBy(*by).pivot(column, values).agg(F.expr(agg)).fillna(empty, values)


def unpivot(df: DataFrame, by: list[str], columns: list[str], name: str = "name", value: str = "value") -> DataFrame:
    return df.unpivot(by, columns, name, value)


def rank_within(df: DataFrame, by: list[str], order: list[Column], **columns: str) -> DataFrame:
    """New columns: row_number, rank, dense_rank, percent_rank, cume_dist, or "ntile N"."""
    w, out = Window.partitionBy(*by).orderBy(*order), df
    for name, fn in columns.items():
        kind, _, n = fn.partition(" ")
        out = out.withColumn(name, (F.ntile(int(n)) if kind == "ntile" else {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}[kind]()).over(w))
    return out


def analytic(df: DataFrame, by: list[str], order: list[Column], **columns: tuple) -> DataFrame:
    """New columns (function, column[, n]): lag, lead, first, last, nth."""
    w = Window.partitionBy(*by).orderBy(*order)
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    for name, (kind, column, *n) in columns.items():
        if kind in ("lag", "lead"):
            df = df.withColumn(name, {"lag": F.lag, "lead": F.lead}[kind](column, *n).over(w))
        else:
            df = df.withColumn(name, {"first": F.first, "last": F.last, "nth": F.nth_value}[kind](column, *n).over(whole))
    return df


def framed_agg(df: DataFrame, by: list[str], order: list[Column], frame: tuple, **aggs: str) -> DataFrame:
    """Aggregates over a frame ("rows" or "range", from, to); None is unbounded. A range frame has one order column."""
    kind, lo, hi = frame
    ends = (Window.unboundedPreceding if lo is None else lo, Window.unboundedFollowing if hi is None else hi)
    w = Window.partitionBy(*by).orderBy(*order)
    w = w.rowsBetween(*ends) if kind == "rows" else w.rangeBetween(*ends)
    return df.select("*", *(F.expr(e).over(w).alias(n) for n, e in aggs.items()))


def sample_nodes(df: DataFrame, key: str, one_in: int, salt: int = 0) -> DataFrame:
    """A sample that depends on the keys alone."""
    return df.where(F.pmod(F.xxhash64(F.lit(salt), key), F.lit(one_in)) == 0)


def cosine_nearest(vectors: DataFrame, key: str, vec: str, query: list[float], k: int) -> DataFrame:
    q = F.array(*(F.lit(float(x)) for x in query))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    own = F.transform(vec, lambda x: x.cast("double"))
    return vectors.select(key, (dot(own, q) / F.sqrt(dot(own, own) * dot(q, q))).alias("cosine")).orderBy(F.desc("cosine"), key).limit(k)
