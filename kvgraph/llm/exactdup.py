"""Exact dedup through an extendible-hash index on shared files [DataFrame operations only].

Keys are 64-bit hashes of the normalised text. A directory of 2^depth slots over the keys' leading bits says which
bucket a key belongs to; a bucket that holds more keys than its capacity splits by one more bit, and where that bit is
beyond the directory's depth, the directory doubles, until no bucket is overfull. Texts go to the owners of their
buckets, tasks that hold a range of buckets: there equal keys are told apart by their bytes, other texts of one key
become a chain, and each entry gets the id that stays. Texts said very often (their keys are few enough to be
broadcast) are folded first, salted, where they lie. Rows then look up their entry: directory, bucket, key, digest.

Defined cases: null text counts as empty, and empty texts are copies of each other; rows that share id and
text all get the same answer, and one of them stays in exact_dedup; rows without an id get one too, and stay only if no copy has an id; an empty
table gives an empty index; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import math
import string

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stage

CAPACITY = 1 << 16
#: A key said this often is hot, or, in larger tables, one with a share of 1 / MOST_HOT: so there are MOST_HOT at most.
HOT, MOST_HOT, SALTS = 64, 50_000, 16
#: A directory of up to this many slots is broadcast.
BROADCAST_SLOTS = 200_000


def normalised(text_col: str) -> Column:
    return F.translate(F.coalesce(F.col(text_col), F.lit("")), string.ascii_uppercase, string.ascii_lowercase)


def directory(keys: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """(slot, bucket, local_depth, depth) for each slot in use, over a column h of distinct 64-bit keys.

    The directory doubles until no slot holds more than ``capacity`` keys; a bucket is all slots that agree in the
    fewest leading bits that suffice. Counts of all depths come from one histogram of the deepest slots.
    """
    keys = keys.select("h")
    deep = min(63, max(1, math.ceil(math.log2(max(keys.count(), 1) / capacity + 1)) + 1))
    while True:
        slots = stage(keys.groupBy(F.shiftrightunsigned("h", 64 - deep).alias("slot")).agg(F.count(F.lit(1)).alias("n")), "slots")
        if deep == 63 or (slots.agg(F.max("n")).first()[0] or 0) <= capacity:
            break
        deep = min(63, deep + 1)
    levels = slots.select("slot", "n", F.explode(F.sequence(F.lit(0), F.lit(deep))).alias("d")).withColumn("prefix", F.expr(f"shiftright(slot, {deep} - d)"))
    held = levels.groupBy("d", "prefix").agg(F.sum("n").alias("held")).where((F.col("held") <= capacity) | (F.col("d") == deep))
    fits = levels.join(held, ["d", "prefix"]).groupBy("slot").agg(F.min("d").alias("local_depth"))
    return fits.withColumn("bucket", F.expr(f"shiftleft(shiftright(slot, {deep} - local_depth), {deep} - local_depth)")).withColumn("depth", F.lit(deep))


class Index:
    """An index over documents, on shared files: the directory (slots), and the entries (bucket, local_depth, h, chain,
    text_sha256, keep_id, group_size), a row a distinct text, sorted by bucket and key."""

    def __init__(self, slots: DataFrame, entries: DataFrame, hot: DataFrame, keys: DataFrame):
        self.slots, self.entries, self.hot, self.keys = slots, entries, hot, keys

    def bucketed(self, rows: DataFrame) -> DataFrame:
        """Rows with a key h, and the bucket that the directory gives it."""
        depth = self.slots.agg(F.max("depth")).first()[0] or 1
        few = self.slots.limit(BROADCAST_SLOTS + 1).count() <= BROADCAST_SLOTS
        slots = self.slots.select("slot", "bucket", "local_depth")
        return rows.withColumn("slot", F.shiftrightunsigned("h", 64 - depth)).join(F.broadcast(slots) if few else slots, "slot").drop("slot")

    def found(self) -> DataFrame:
        """doc_id, keep_id, group_size, text_sha256, h of every row, by the directory, its bucket's entries, and the
        chain. Rows of hot keys meet their entries by broadcast, so no task gets a hot text's rows."""
        on, out = ["bucket", "h", "text_sha256"], ["doc_id", "h", "text_sha256", "keep_id", "group_size"]
        rows = self.bucketed(self.keys).drop("local_depth")
        entries = self.entries.select(*on, "keep_id", "group_size")
        hot = F.broadcast(self.hot.select("h"))
        cold = rows.join(hot, "h", "left_anti").join(entries, on).select(*out)
        return cold.union(rows.join(hot, "h", "left_semi").join(F.broadcast(entries.join(hot, "h", "left_semi")), on).select(*out))


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY) -> Index:
    norm, given = normalised(text_col), F.col(id_col)
    keys = stage(docs.select(given.alias("doc_id"), F.xxhash64(norm).alias("h"), F.sha2(norm, 256).alias("text_sha256")), "keys")
    counts = stage(keys.groupBy("h").agg(F.count(F.lit(1)).alias("n")), "counts")
    rows = counts.agg(F.sum("n")).first()[0] or 0
    hot = stage(counts.where(F.col("n") > max(HOT, rows // MOST_HOT)).select("h"), "hot")  # MOST_HOT rows at most
    slots = stage(directory(counts, capacity), "directory")
    index = Index(slots, None, hot, keys)

    texts = docs.select(given.alias("doc_id"), norm.alias("norm")).withColumn("h", F.xxhash64("norm"))
    one = texts.join(F.broadcast(hot), "h", "left_anti").select("h", "norm", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("n"))
    salt = F.pmod(F.xxhash64("doc_id"), F.lit(SALTS))
    many = texts.join(F.broadcast(hot), "h", "left_semi").groupBy("h", "norm", salt.alias("salt")).agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("n")).drop("salt")
    # Owners hold ranges of buckets; grouping and numbering of chains need no exchange after this one.
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    owned = index.bucketed(one.union(many)).repartitionByRange(parts, "bucket", "h")
    entries = owned.groupBy("bucket", "h", "local_depth", "norm").agg(F.max("keep_id").alias("keep_id"), F.sum("n").alias("group_size"))
    chain = F.row_number().over(Window.partitionBy("bucket", "h").orderBy("norm")) - 1
    placed = entries.withColumn("chain", chain).select("bucket", "local_depth", "h", "chain", F.sha2("norm", 256).alias("text_sha256"), "keep_id", "group_size")
    index.entries = stage(placed, "index")
    return index


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY) -> DataFrame:
    """One row per document: doc_id, keep_id (largest id of the equal texts), group_size, kept, text_sha256."""
    rows = build_index(docs, id_col, text_col, capacity).found()
    return rows.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each text, columns as they came: of rows that share id and text, too, one stays."""
    norm, given = normalised(text_col), F.col(id_col)
    # Struct keys hold null equal to null, in joins as in windows. Of one type with those of the index, read from files,
    # they are exchanged once for both.
    key = F.struct(F.xxhash64(norm).alias("h"), F.sha2(norm, 256).alias("text_sha256"), given.alias("id"))
    keyed = docs.withColumn("__key", key.cast(f"struct<h:bigint,text_sha256:string,id:{docs.schema[id_col].dataType.simpleString()}>"))
    plain = [F.col(c) for c, kind in docs.dtypes if "map<" not in kind and "variant" not in kind]  # the others have no hash
    one = Window.partitionBy("__key").orderBy(F.col(text_col), F.xxhash64(*plain))
    keyed = keyed.withColumn("__copy", F.row_number().over(one)).where("__copy = 1")  # the limit acts before the exchange, so no key is hot
    keep = build_index(docs, id_col, text_col).entries.select(F.struct("h", "text_sha256", F.col("keep_id").alias("id")).alias("__keep"))
    return keyed.join(keep, F.col("__key") == F.col("__keep"), "left_semi").select(*docs.columns)


ORACLE = """
with d as (select doc_id, sha256(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) as text_sha256 from documents)
select doc_id, max(doc_id) over (partition by text_sha256) as keep_id, count(*) over (partition by text_sha256) as group_size,
  doc_id = max(doc_id) over (partition by text_sha256) as kept, text_sha256 from d
"""
