"""Near-duplicate documents by dart-throwing weighted MinHash and banded joining.

Every weighted element owns a region of weight x rank, made of cells of weight 1 and a last one of what is left. Darts
fall on a cell as a Poisson process that is a function of the cell alone: the gaps between its darts are hashed
exponentials and each has a hashed height, so whoever holds the cell sees the same darts, and takes those below its
weight. Each dart has a rank and a hashed coordinate; a signature keeps the earliest dart of each of k coordinates.
Only ranks below (k ln k + 2k) / total weight are thrown, which fills all coordinates but rarely (then the limit
doubles), so a document costs its size plus k log k, not their product. Two documents agree in a coordinate with a
chance equal to their weighted Jaccard similarity: the sum of the lesser weights over the sum of the greater.

Elements are word shingles. A shingle that a document says n times weighs 1 + ln n by default (``log``), so saying a
passage again counts, but ever less; ``set`` and ``count`` weigh it 1 and n, and any other growth can be given.
Links are decided by the weighted similarity, exactly.

Documents whose weighted shingles are equal are one node. Nodes that agree in a whole band share a bucket. In a
bucket every node meets the bucket's two leaders (least and greatest by a hash of bucket and node); links are
checked exactly. In buckets that still hold several components, all meet the two nodes
with least of their own; at last nodes outside a bucket's commonest component meet all of the
bucket, so no pair of a bucket that could join two components stays untested, though a large group of
near copies makes a number of pairs in proportion to its size. Before these meet, weights of their shared
shingles by parts bound the overlap of two nodes, so variants too far from each other make no pairs; the meeting of a
bucket is dealt over tasks by a salt and by classes of size.

Defined cases: words are split at white space after lower-casing; a text of fewer than five words is one shingle; null
texts, texts without a word and rows without an id are alone in their class in near_groups (of rows that share an id
each is judged by its own text, and those of the class's least id are all kept); in near_dedup rows without an id
and repeated ids are documents like others, and of rows with the same text one stays; rows without a word all stay; an
empty table gives no rows; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.semijoin import HASHES, filtered
from .common import components, stage

BANDS, ROWS, WORDS, SIMILARITY, SPREAD, MEETING = 25, 5, 5, 0.8, 128, 128
M = np.uint64
STEP, FACTORS, SHIFTS = M(0x9E3779B97F4A7C15), (M(0xBF58476D1CE4E5B9), M(0x94D049BB133111EB)), (M(30), M(27), M(31))


def scramble(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix64); the multipliers and shifts are fixed values."""
    x = np.add(x, STEP, dtype=M)
    y = x >> SHIFTS[0]
    x ^= y
    x *= FACTORS[0]
    x ^= np.right_shift(x, SHIFTS[1], out=y)
    x *= FACTORS[1]
    x ^= np.right_shift(x, SHIFTS[2], out=y)
    return x


class Words(dict):
    """Hashes of words, made when first asked for."""

    def __missing__(self, word: str) -> int:
        self[word] = found = xxhash.xxh64_intdigest(word.encode("utf-8", "surrogatepass"))
        return found


class Shingler:
    """Hashes of word runs; word hashes are remembered, up to a bound."""

    def __init__(self, words: int = WORDS, remember: int = 500_000):
        self.words, self.remember, self.known = words, remember, Words()

    def __call__(self, text: str | None) -> np.ndarray:
        found = (text or "").lower().split()
        if not found:
            return np.empty(0, M)
        known = self.known
        if len(known) > self.remember:
            known.clear()
        h = np.fromiter(map(known.__getitem__, found), M, len(found))
        n = max(1, len(h) - self.words + 1)
        out = np.full(n, len(h) if n == 1 else self.words, M)
        for i in range(min(self.words, len(h))):
            out = scramble(out ^ h[i : i + n])
        return out


LEVELS = 256


def levels(weight: str | list[float]) -> np.ndarray:
    """What a shingle's n-th occurrence adds to its weight, for n = 1, 2, ..., 255 (and all beyond, as 255); at most 1."""
    return _levels(weight if isinstance(weight, str) else tuple(weight))


@lru_cache(maxsize=64)
def _levels(weight: str | tuple[float, ...]) -> np.ndarray:
    n = np.arange(1, LEVELS, dtype=np.float64)
    if isinstance(weight, str):
        added = {"set": (n == 1) * 1.0, "count": np.ones(LEVELS - 1), "log": np.concatenate([[1.0], np.log(n[1:] / n[:-1])])}[weight]
    else:
        added = np.concatenate([np.asarray(weight, np.float64), np.full(LEVELS - 1, weight[-1])])[: LEVELS - 1]
    if not ((added >= 0) & (added <= 1)).all() or added[0] <= 0:
        raise ValueError("an occurrence adds a weight from 0 to 1, the first one more than 0")
    out = np.concatenate([[0.0], added])
    out.flags.writeable = False
    return out


def cells(shingles: np.ndarray, weight: str | list[float] = "set") -> np.ndarray:
    """Cells of the shingles' regions, one an occurrence that adds weight; the lowest byte of a cell tells which (level)."""
    values, counts = np.unique(shingles, return_counts=True)
    added = levels(weight)
    if not added[2:].any():
        return np.sort((values & ~M(255)) | M(1))
    nth = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts) + 1
    level = np.minimum(nth, LEVELS - 1).astype(M)
    first = np.repeat(values, counts)
    out = np.where(nth == 1, first, scramble(first ^ scramble(nth.astype(M))))
    return np.unique(((out & ~M(255)) | level)[added[level.astype(np.int64)] > 0])


def weights(cell: np.ndarray, weight: str | list[float]) -> np.ndarray:
    return levels(weight)[(cell & M(255)).astype(np.int64)]


def regions(elements: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cells and their weights for elements of any positive weights, such as frequencies times inverse document
    frequencies: whole cells, and a last one of the rest."""
    whole = np.ceil(weight).astype(np.int64)
    nth = np.arange(whole.sum()) - np.repeat(np.cumsum(whole) - whole, whole)
    cell = scramble(np.repeat(elements, whole) ^ scramble(nth.astype(M)))
    return cell, np.minimum(1.0, np.repeat(weight, whole) - nth)


def even(x: np.ndarray) -> np.ndarray:
    """Numbers from 0 to 1 by hash."""
    return ((scramble(x) >> M(11)).astype(np.float64) + 1.0) / 9007199254740993.0


def gaps(cell: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The j-th dart of each cell: its hash, and its distance in rank from the one before."""
    h = scramble(cell ^ scramble(j.astype(M)))
    return h, -np.log(even(h))


def height(h: np.ndarray) -> np.ndarray:
    """The height of a dart, from 0 to 1."""
    return even(h ^ M(0x2545F4914F6CDD1D))


def signature(cell: np.ndarray, k: int, weight: np.ndarray | None = None) -> np.ndarray:
    """The earliest dart's hash at each of k coordinates, for cells of weights from 0 to 1 (all 1 if not given)."""
    most = np.ones(len(cell)) if weight is None else weight
    limit = (k * math.log(k) + 2 * k) / most.sum()
    while True:
        h, rank = gaps(cell, np.ones(1))
        near = rank <= limit
        live, top, last, j = cell[near], most[near], rank[near], 2
        hit = height(h[near]) <= top
        darts, ranks = [h[near][hit]], [last[hit]]
        while len(live):
            width = int(limit * 1.1) + 3
            h, gap = gaps(live[:, None], np.arange(j, j + width)[None, :])
            gap[:, 0] = last + gap[:, 0]
            rank = np.cumsum(gap, axis=1)
            near = rank <= limit
            thrown = h[near]  # heights of darts that count only
            hit = height(thrown) <= np.repeat(top, near.sum(axis=1))
            darts.append(thrown[hit])
            ranks.append(rank[near][hit])
            go = near[:, -1]
            live, top, last, j = live[go], top[go], rank[go, -1], j + width
        h, rank = np.concatenate(darts), np.concatenate(ranks)
        order = np.argsort(rank, kind="stable")
        where, first = np.unique((scramble(h ^ M(0x5BD1E995)) % M(k)).astype(np.int64)[order], return_index=True)
        if len(where) == k:
            return h[order][first]
        limit *= 2


def band_keys(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    s = sig[: bands * rows].reshape(bands, rows)
    out = scramble(np.arange(bands, dtype=M))
    for i in range(rows):
        out = scramble(out ^ s[:, i])
    return out.view(np.int64)


def digest(cell: np.ndarray) -> np.ndarray:
    """128 bits of a document's cells; the first 64 name its node."""
    return np.frombuffer(xxhash.xxh3_128_digest(cell.tobytes()), np.int64)


def signer(bands: int, rows: int, words: int, weight: str | list[float]):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingle = Shingler(words)
        for b in batches:
            out = {"d1": [], "d2": [], "n": [], "bands": []}
            for text in b["text"]:
                c = cells(shingle(text), weight)
                if len(c):
                    w = weights(c, weight)
                    found = (*map(int, digest(c)), float(w.sum()), band_keys(signature(c, bands * rows, w), bands, rows))
                else:
                    found = (None, None, 0.0, None)
                for name, x in zip(out, found, strict=True):
                    out[name].append(x)
            # Nullable integers from the start: by way of floats, digests beside a null would lose bits.
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "text_hash": b["text_hash"]} | out | {k: pd.array(out[k], dtype="Int64") for k in ("d1", "d2")})

    return run


def cell_lists(words: int, weight: str | list[float]):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingle = Shingler(words)
        for b in batches:
            found = [cells(shingle(t), weight) for t in b["text"]]
            yield pd.DataFrame({"tid": [digest(c)[0] for c in found], "cells": [c.view(np.int64) for c in found], "n": [float(weights(c, weight).sum()) for c in found]})

    return run


def spread_weights(weight: str | list[float]):
    """The weight of a node's shared cells in each of SPREAD parts: the sum of the lesser ones of two nodes bounds their
    overlap, and what different ones of their shingles are missing adds up in it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for cells_, alone in zip(b.column(1), b.column(2), strict=True):
                c = np.asarray(cells_.values)
                if alone.is_valid:
                    c = np.setdiff1d(c, np.asarray(alone.values), assume_unique=True)
                # The lowest byte is the level, so parts go by the bits above it.
                out.append(np.bincount(((c >> 8) % SPREAD).astype(np.int64), weights(c.view(M), weight), minlength=SPREAD))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.list_(pa.float64()))], ["tid", "spread"])

    return run


def checked(pairs: DataFrame, lists: DataFrame, similarity: float, weight: str | list[float]) -> DataFrame:
    """The pairs (a, b) that are similar enough: weight of the common cells over that of all, exactly."""
    left, right = lists.select(F.col("tid").alias("a"), F.col("cells").alias("ca"), F.col("n").alias("na")), lists.select(F.col("tid").alias("b"), F.col("cells").alias("cb"), F.col("n").alias("nb"))
    common = F.array_intersect("ca", "cb")
    added = levels(weight)
    if (added[2:] == 0).all() or (added[1:] == 1).all():
        shared = F.size(common) * F.lit(float(added[1]))
    else:
        table = F.array(*(F.lit(float(x)) for x in added))
        above = F.aggregate(F.filter(common, lambda c: c.bitwiseAND(F.lit(255)) > 1), F.lit(0.0), lambda s, c: s + F.get(table, c.bitwiseAND(F.lit(255)).cast("int")) - F.lit(float(added[1])))
        shared = F.size(common) * F.lit(float(added[1])) + above
    both = pairs.join(left, "a").join(right, "b").withColumn("common", shared)
    return both.where(F.col("common") >= similarity * (F.col("na") + F.col("nb") - F.col("common")) - 1e-9).select("a", "b")


def among(lists: DataFrame, pairs: DataFrame) -> DataFrame:
    """The lists of nodes that are in a pair."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    return lists.join(ids, lists.tid == ids.node, "left_semi")


def labelled(members: DataFrame, label: DataFrame) -> DataFrame:
    """Members with the label of their component; a node without links is its own."""
    return members.join(label, members.tid == label.node, "left").drop("node").withColumn("label", F.coalesce("label", "tid"))


def unsettled(members: DataFrame) -> DataFrame:
    """Members of buckets that hold several components, with the commonest label of their bucket."""
    split = members.groupBy("key", "label").agg(F.count(F.lit(1)).alias("c")).groupBy("key").agg(F.max_by("label", "c").alias("most"), F.count(F.lit(1)).alias("labels"))
    return members.join(split.where("labels > 1").drop("labels"), "key")


def classes(source: DataFrame, similarity: float = SIMILARITY, bands: int = BANDS, rows: int = ROWS, words: int = WORDS, weight: str | list[float] = "log") -> tuple[DataFrame, DataFrame, int]:
    """Of rows (doc_id, text_hash, text): doc_id, text_hash, label of each row, staged, the label being null for texts
    without a word; nodes with the label of their class; and the number of rows from which a group counts as large."""
    signed = stage(source.mapInPandas(signer(bands, rows, words, weight), "doc_id long, text_hash long, d1 long, d2 long, n double, bands array<long>"), "signed")
    nodes = signed.where("d1 is not null").groupBy(F.col("d1").alias("tid")).agg(F.min(F.struct("text_hash", "doc_id")).alias("rep"), F.first("n").alias("n"), F.first("bands").alias("bands"))
    nodes = stage(nodes, "nodes")  # equal cells have equal bands
    buckets = nodes.select("tid", "n", F.explode("bands").alias("key"))
    # Most keys are one node's: they are counted bare, and only rows of the others are looked at for leaders.
    met = stage(buckets.groupBy("key").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("key"), "met")
    shared = stage(buckets.join(met, "key", "left_semi").withColumn("o", F.xxhash64("key", "tid")), "shared")
    led = shared.groupBy("key").agg(F.min_by(F.struct("tid", "n"), "o").alias("l1"), F.max_by(F.struct("tid", "n"), "o").alias("l2"))
    members = stage(shared.drop("o").join(led, "key"), "members")

    like = F.least("n", "m") >= similarity * F.greatest("n", "m") - 1e-9
    pair = lambda df: df.where((F.col("tid") != F.col("other")) & like).select(F.least("tid", "other").alias("a"), F.greatest("tid", "other").alias("b"))
    first = members.select("tid", "n", F.explode(F.array("l1", "l2")).alias("l")).select("tid", "n", F.col("l.tid").alias("other"), F.col("l.n").alias("m"))
    first = stage(pair(first).distinct(), "pairs")

    # Only documents that share a bucket with others are shingled again, to be checked.
    wanted = stage(nodes.join(members.select("tid").distinct(), "tid", "left_semi").select("tid", "rep", "n"), "wanted")
    one = wanted.select(F.col("rep.text_hash").alias("__h"), F.col("rep.doc_id").alias("__i"))
    mine = (F.col("text_hash") == F.col("__h")) & F.col("doc_id").eqNullSafe(F.col("__i"))
    # A Bloom filter of the wanted hashes goes first, so texts that aren't wanted don't move; the exact join follows.
    texts = filtered(source, one.select(F.col("__h").alias("__m0")), "text_hash", HASHES).join(one, mine, "left_semi").select("text_hash", "text")
    # Only where rows repeat, id included, are their texts told apart; otherwise none moves.
    if not signed.join(one, mine, "left_semi").groupBy("text_hash").count().where("count > 1").isEmpty():
        texts = texts.dropDuplicates(["text_hash"])
    texts = texts.select("text")
    lists = texts.mapInPandas(cell_lists(words, weight), "tid long, cells array<long>, n double")
    lists = stage(lists, "cells")
    links = stage(checked(first, lists, similarity, weight), "links")

    named = stage(labelled(members.select("key", "tid", "n"), components(links)), "named")
    open_ = stage(unsettled(named), "open")
    # A shingle that no other open node has is in no intersection; what is left bounds the overlap of any pair.
    shingles = lists.join(open_.select("tid").distinct(), "tid", "left_semi").select("tid", F.explode("cells").alias("cell"))
    alone = shingles.groupBy("cell").agg(F.count(F.lit(1)).alias("c"), F.min("tid").alias("tid")).where("c = 1").groupBy("tid").agg(F.collect_list("cell").alias("alone"))
    marks = lists.join(open_.select("tid").distinct(), "tid", "left_semi").join(alone, "tid", "left").select("tid", "cells", "alone").mapInArrow(spread_weights(weight), "tid long, spread array<double>")
    bounded = stage(open_.drop("most").join(marks, "tid").withColumn("o", F.xxhash64("tid", "key")), "bounded")
    # Variants of one text lie nearest to those with least of their own: all meet the two most central nodes of the bucket.
    total = lambda x: F.aggregate(x, F.lit(0.0), lambda s, v: s + v)
    node, share = F.struct("tid", "n", "label", "spread"), total("spread") / F.col("n")
    central = bounded.groupBy("key").agg(F.max_by(node, F.struct(share, "o")).alias("l1"), F.max_by(node, F.struct(share, -F.col("o"))).alias("l2"))
    towards = bounded.join(central, "key").select("tid", "n", "label", "spread", F.explode(F.array("l1", "l2")).alias("l"))
    towards = towards.select("tid", "n", "label", "spread", F.col("l.tid").alias("other"), F.col("l.n").alias("m"), F.col("l.label").alias("olabel"), F.col("l.spread").alias("ospread"))
    overlap = total(F.zip_with("spread", "ospread", lambda a, b: F.least(a, b)))
    may = (F.col("label") != F.col("olabel")) & like & (overlap >= similarity * (F.col("n") + F.col("m") - overlap) - 1e-9)
    central_pairs = stage(pair(towards.where(may)).distinct().join(first, ["a", "b"], "left_anti"), "central")
    links = stage(links.union(checked(central_pairs, among(lists, central_pairs), similarity, weight)), "links2")

    bounded = unsettled(labelled(bounded.drop("label", "o"), components(links)))
    bounded = stage(bounded, "still")
    # Nodes of like weight are in the same class of size or in neighbouring ones. A bucket's nodes are dealt by a salt,
    # and those outside its commonest component go to all of it, so a large bucket is many small meetings.
    size = F.floor(F.log("n") / F.lit(-math.log(min(similarity, 0.999)))).cast("int")
    heavy = bounded.groupBy("key").agg(F.ceil(F.count(F.lit(1)) / MEETING).alias("salts"))
    others = bounded.where("label <> most").join(heavy, "key").select("key", F.col("tid").alias("other"), F.col("n").alias("m"), F.col("label").alias("olabel"), F.col("spread").alias("ospread"), size.alias("osize"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts") - 1)).alias("salt"))
    others = others.withColumn("size", F.explode(F.array(F.col("osize") - 1, F.col("osize"), F.col("osize") + 1))).drop("osize")
    dealt = bounded.join(heavy, "key").withColumn("salt", F.pmod(F.xxhash64("tid"), F.col("salts"))).withColumn("size", size)
    second = stage(pair(dealt.join(others, ["key", "salt", "size"]).where(may)).distinct().join(first.union(central_pairs), ["a", "b"], "left_anti"), "second")
    links = stage(links.union(checked(second, among(lists, second), similarity, weight)), "alllinks")

    label = components(links)
    classed = stage(nodes.select("tid").join(label, nodes.tid == label.node, "left").select("tid", F.coalesce("label", "tid").alias("label")), "classed")
    # A group of equal texts, or a class, may hold a third of all rows: those few meet their rows by broadcast.
    common = signed.where("d1 is not null").groupBy(F.col("d1").alias("tid")).agg(F.count(F.lit(1)).alias("c"))
    total_rows = common.agg(F.sum("c")).first()[0] or 0
    many = max(64, total_rows // 50_000)  # so there are 50 000 of them at most
    hot = F.broadcast(stage(common.where(F.col("c") > many).select("tid"), "hot"))
    ids = signed.select("doc_id", "text_hash", F.col("d1").alias("tid"))
    out = ["doc_id", "text_hash", "label"]
    cold = ids.where("tid is not null").join(hot, "tid", "left_anti").join(classed, "tid").select(*out)
    none = ids.where("tid is null").select("doc_id", "text_hash", F.lit(None).cast("long").alias("label"))
    named = cold.union(ids.join(hot, "tid").join(F.broadcast(classed.join(hot, "tid")), "tid").select(*out)).union(none)
    return stage(named, "classes"), classed, many


def prepared(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text_col).alias("text_hash"), F.col(text_col).alias("text"))


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """One row per document: doc_id, class_id (least id of its class), class_size, kept (it is that one).

    how: similarity, bands, rows, words; weight: "set", "count", "log", or what a shingle's first, second, ...
    occurrence adds to its weight.
    """
    source = prepared(docs, id_col, text_col)
    rows, _, many = classes(source.where("doc_id is not null"), **how)
    named = rows.where("label is not null")
    sizes = stage(named.groupBy("label").agg(F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("class_size")), "sizes")
    large = F.broadcast(sizes.where(F.col("class_size") > many))
    columns = ["doc_id", "class_id", "class_size"]
    out = named.join(large.select("label"), "label", "left_anti").join(sizes, "label").select(*columns).union(named.join(large, "label").select(*columns))
    out = out.select(*columns, (F.col("doc_id") == F.col("class_id")).alias("kept"))
    alone = rows.where("label is null").select("doc_id").union(source.where("doc_id is null").select("doc_id"))
    return out.union(alone.select("doc_id", F.col("doc_id").alias("class_id"), F.lit(1).cast("long"), F.lit(True)))


def near_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """The documents that stay, one of each class: that with the least id, null last, and of equal ids the least hash
    of the text; columns as they came. Texts without a word all stay."""
    columns, kind = docs.columns, f"struct<doc_id:{docs.schema[id_col].dataType.simpleString()},text_hash:bigint>"
    key = F.struct(F.col(id_col).alias("doc_id"), F.xxhash64(text_col).alias("text_hash")).cast(kind)
    rows, _, _ = classes(prepared(docs, id_col, text_col), **how)
    named = rows.where("label is not null").select("label", F.struct(F.col("doc_id").cast(docs.schema[id_col].dataType).alias("doc_id"), "text_hash").cast(kind).alias("key"), F.struct(F.col("doc_id").isNull(), "doc_id", "text_hash").alias("place"))
    each = stage(named.groupBy("label", "key").agg(F.count(F.lit(1)).alias("copies"), F.first("place").alias("place")), "each")
    first = each.groupBy("label").agg(F.min("place").alias("place"))
    gone = each.join(first, ["label", "place"], "left_anti").select(F.col("key").alias("__gone"))
    left = docs.withColumn("__key", key).join(gone, F.col("__key") == F.col("__gone"), "left_anti")
    again = stage(each.where("copies > 1").select(F.col("key").alias("__again")), "again")
    if again.isEmpty():
        return left.select(*columns)
    # Of rows that agree in id and text one stays; the limit acts before the exchange, so no key is hot.
    plain = [F.col(c) for c, t in docs.dtypes if "map<" not in t and "variant" not in t]
    one = Window.partitionBy("__key").orderBy(F.xxhash64(*plain))
    some = left.join(again, F.col("__key") == F.col("__again"), "left_semi").withColumn("__copy", F.row_number().over(one)).where("__copy = 1")
    return left.join(again, F.col("__key") == F.col("__again"), "left_anti").select(*columns).union(some.select(*columns))
