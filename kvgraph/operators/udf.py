"""Users' own functions in expressions of plans: scalar, grouped and table functions, and Python bodies of pairs."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import PandasUDFType, pandas_udf, udtf

from ..algebra import ForEach, Plan


def register(spark: SparkSession, name: str, fn, returns: str) -> None:
    """An Arrow-batched scalar function (pandas Series in and out), usable in select and project."""
    spark.udf.register(name, pandas_udf(fn, returns))


def register_grouped(spark: SparkSession, name: str, fn: Callable[[pd.Series], float], returns: str) -> None:
    """A function of all of a group's values (a pandas Series in, one value out), usable in group. A group's values
    are in one task's memory, so it is not for hubs."""
    spark.udf.register(name, pandas_udf(fn, returns, PandasUDFType.GROUPED_AGG))


def register_table(spark: SparkSession, name: str, cls: type, returns: str) -> None:
    """A table function, usable in SQL."""
    spark.udtf.register(name, udtf(cls, returnType=returns))


def for_each_python(rows: Plan, body: Callable[[pd.DataFrame], pd.DataFrame], returns: str) -> ForEach:
    """An opaque Python body: rows of one pair in, rows with the columns ``returns`` (k first) out."""
    return ForEach(rows, body, "udf", returns=returns)
