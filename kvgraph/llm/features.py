"""Hashed n-gram features of whole texts, and the bounded sample that classifiers are fitted on."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

U = np.uint32


def char_ngrams(text: str, dims: int, longest: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """Indices (of dims, a power of two) and counts of the hashed character 1- to longest-grams of a text."""
    x = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), U)
    if not len(x):
        return np.empty(0, np.int64), np.empty(0)
    counts = np.zeros(dims, np.int64)
    h = np.zeros(len(x), U)
    for n in range(1, longest + 1):
        if len(x) < n:
            break
        h = (h[: len(x) - n + 1] * U(0x01000193)) ^ (x[n - 1 :] * U(0x9E3779B1))
        mixed = (h ^ (h >> U(15))) * U(0x85EBCA6B)
        counts += np.bincount((mixed >> U(32 - dims.bit_length() + 1)).astype(np.int64), minlength=dims)
    i = np.nonzero(counts)[0]
    return i, counts[i].astype(np.float64)


#: How features travel to the driver: 2-byte indices (up to 65 536 of them) and 4-byte values.
PACKED = [("at", pa.binary()), ("value", pa.binary())]


def packed(at: np.ndarray, value: np.ndarray) -> dict[str, bytes]:
    return {"at": at.astype("<u2").tobytes(), "value": value.astype("<f4").tobytes()}


def unpacked(row) -> tuple[np.ndarray, np.ndarray]:
    """Indices and values, kept as small as they came: numpy widens them where they are used."""
    return np.frombuffer(row["at"], "<u2"), np.frombuffer(row["value"], "<f4")


def bounded_sample(rows: DataFrame, id_col: str, most: int, seed: int) -> DataFrame:
    """About ``most`` rows picked by a hash of their id (all, where there are no more), for fitting.

    The rate comes from a count of the rows, so what reaches the driver doesn't grow with the table; the pick
    doesn't depend on where rows lie.
    """
    n = rows.count()
    if n <= most:
        return rows
    return rows.where(F.pmod(F.xxhash64(F.lit(seed), F.col(id_col)), F.lit(1 << 30)) < F.lit(int((1 << 30) * most / n)))


def stratified_sample(rows: DataFrame, id_col: str, label: str, most: int, seed: int, most_labels: int = 1000) -> DataFrame:
    """As bounded_sample, with an equal share for every label: rare ones come with all their rows, common ones with as
    many as fit. More than ``most_labels`` labels are refused."""
    counts = rows.groupBy(label).agg(F.count(F.lit(1)).alias("n")).orderBy("n", label).limit(most_labels + 1).collect()
    if len(counts) > most_labels:
        raise ValueError(f"more than {most_labels} labels")
    rates, left = {}, most
    for k, (name, n) in enumerate(counts):
        share = left / (len(counts) - k)
        rates[name] = min(1.0, share / n)
        left -= min(n, share)
    place = F.pmod(F.xxhash64(F.lit(seed), F.col(id_col)), F.lit(1 << 30))
    limit = F.lit(0)
    for name, rate in rates.items():
        limit = F.when(F.col(label) == name, F.lit(int((1 << 30) * rate))).otherwise(limit)
    return rows.where(place < limit)
