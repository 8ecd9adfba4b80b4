"""Shared working folder, staged tables, global numbering, layouts of pair sets, and index upkeep."""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid
from urllib.parse import urlsplit

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a temporary folder, but on one machine only (master local)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="kvgraph-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def staged_root(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/staged/{spark.sparkContext.applicationId}"


_swept: set[str] = set()


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new path in this application's folder, which goes when the driver ends."""
    root = staged_root(spark)
    if root not in _swept:
        _swept.add(root)
        atexit.register(_at_exit, spark, root)
    return f"{root}/{name}-{uuid.uuid4().hex}"


def _at_exit(spark: SparkSession, root: str) -> None:
    try:
        if root.startswith("file:") or "://" not in root:
            shutil.rmtree(urlsplit(root).path, ignore_errors=True)
        elif spark.sparkContext._jsc is not None:
            remove(spark, root)
    except Exception:  # noqa: BLE001 - the session may be gone; then the folder stays
        pass


def remove(spark: SparkSession, path: str) -> None:
    """Delete a file or folder of any file system that Spark knows."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def sweep(spark: SparkSession) -> None:
    """Delete all that this application has staged; DataFrames that read it are of no use then."""
    remove(spark, staged_root(spark))


#: A setting of the session, not of the cluster: exchanged files go as soon as the query that made them ends.
RELEASE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def write_released(df: DataFrame, path: str, *by: str, mode: str = "error") -> None:
    """Write df as Parquet, in folders by the columns of by; what it exchanged goes with the end of the write instead of at some later collection of
    the driver's garbage. The session's own choice is back afterwards."""
    conf = df.sparkSession.conf
    was = conf.get(RELEASE, None)
    conf.set(RELEASE, "true")
    try:
        (df.write.partitionBy(*by) if by else df.write).mode(mode).parquet(path)
    finally:
        if was is None:
            conf.unset(RELEASE)
        else:
            conf.set(RELEASE, was)


def stage(df: DataFrame, name: str) -> DataFrame:
    """df written as Parquet in the shared folder and read back; cuts lineage and survives lost executors."""
    path = fresh_path(df.sparkSession, name)
    write_released(df, path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def unstage(*frames: DataFrame) -> None:
    """Delete what these frames were staged as; for rounds of a loop that no later round reads."""
    for df in frames:
        path = getattr(df, "staged_at", None)
        if path:
            remove(df.sparkSession, path)


def index_by(df: DataFrame, columns: list[str]) -> DataFrame:
    """A temporary indexed on columns: bucketed and sorted by them in the shared folder, so that joins on these
    columns find it partitioned and exchange their other side only."""
    spark = df.sparkSession
    path, table = fresh_path(spark, "indexed"), f"kvgraph_indexed_{uuid.uuid4().hex}"
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    df.repartition(buckets, *columns).write.bucketBy(buckets, *columns).sortBy(*columns).option("path", path).saveAsTable(table)
    out = spark.table(table)
    out.schema  # resolved; the files stay when the name goes
    spark.sql(f"drop table {table}")
    out.staged_at = path
    return out


def number(df: DataFrame, order: list[Column], column: str = "n") -> DataFrame:
    """Consecutive numbers from 0 in a global order: range partitions, one count each, numbers within.

    The order must tell rows apart. Only one row per partition goes through a single task.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = stage(df.repartitionByRange(parts, *order).withColumn("__pid", F.spark_partition_id()), "numbered")
    before = Window.orderBy("__pid").rowsBetween(Window.unboundedPreceding, -1)
    offsets = dealt.groupBy("__pid").count().select("__pid", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("__before"))
    within = F.row_number().over(Window.partitionBy("__pid").orderBy(*order))
    return dealt.join(F.broadcast(offsets), "__pid").withColumn(column, F.col("__before") + within - 1).drop("__pid", "__before")


# Layouts: flat (one row a member) is canonical; nested has one row a key; chunked has bitmaps of 32 768 ids.


def to_nested(flat: DataFrame) -> DataFrame:
    return flat.groupBy("k").agg(F.array_sort(F.collect_set("v")).alias("v"))


def to_flat(nested: DataFrame) -> DataFrame:
    return nested.select("k", F.explode("v").alias("v"))


def to_chunked(flat: DataFrame, key: str = "k", member: str = "v") -> DataFrame:
    """(k, bucket, bits): fixed 4096-byte bitmaps, worth it from some 512 members a bucket; ids must be positive."""
    return flat.groupBy(F.col(key).alias("k"), F.bitmap_bucket_number(member).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(member)).alias("bits"))


def from_chunked(chunked: DataFrame) -> DataFrame:
    """Members of bitmaps again, bit by bit (no Python); only bytes with a bit set become rows."""
    byte = F.conv(F.hex(F.substring("bits", F.col("i") + 1, F.lit(1))), 16, 10).cast("int")
    used = F.filter(F.sequence(F.lit(0), F.lit(4095)), lambda i: F.substring("bits", i + 1, F.lit(1)) != F.unhex(F.lit("00")))
    bytes_ = chunked.select("k", "bucket", "bits", F.explode(used).alias("i")).select("k", "bucket", "i", byte.alias("byte"))
    bits = bytes_.select("k", "bucket", "i", "byte", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("b")).where("shiftright(byte, b) & 1 = 1")
    return bits.select("k", ((F.col("bucket") - 1) * 32768 + F.col("i") * 8 + F.col("b") + 1).alias("v"))


# Links and neighbourhood indexes.


def build_forward(df: DataFrame, key: Column, value: Column) -> DataFrame:
    return df.select(key.alias("k"), value.alias("v")).where("k is not null and v is not null")


def build_inverted(forward: DataFrame) -> DataFrame:
    return forward.select(F.col("v").alias("k"), F.col("k").alias("v"))


def build_adjacency(tails: DataFrame, heads: DataFrame, direction: str = "out") -> DataFrame:
    """(k, v, mult) of forward tails and heads (edge to node); mult counts parallel edges."""
    near, far = (tails, heads) if direction == "out" else (heads, tails)
    return near.select(F.col("k").alias("e"), F.col("v").alias("k")).join(far.select(F.col("k").alias("e"), "v"), "e").groupBy("k", "v").agg(F.count(F.lit(1)).alias("mult"))


def apply_changes(index: DataFrame, inserts: DataFrame, deletes: DataFrame) -> DataFrame:
    """The index after edges (k, v) come and go; a pair goes when its last parallel edge goes."""
    return applied(index, changes(inserts, deletes))


def changes(inserts: DataFrame, deletes: DataFrame) -> DataFrame:
    one = lambda df, n: df.select("k", "v", F.lit(n).cast("long").alias("mult"))
    return one(inserts, 1).union(one(deletes, -1)).groupBy("k", "v").agg(F.sum("mult").alias("mult")).where("mult <> 0")


def applied(index: DataFrame, change: DataFrame) -> DataFrame:
    return index.select("k", "v", "mult").union(change.select("k", "v", "mult")).groupBy("k", "v").agg(F.sum("mult").alias("mult")).where("mult > 0")


class StoredIndex:
    """A neighbourhood index (k, v, mult) on files by bucket of the key, kept up to date by rewriting only the buckets
    that changes touch.

    Version n is a manifest: for each bucket the version whose folder holds it. A version reads the one before and
    writes folders of its own, so one that is written again, after a failure, is the same; readers of older versions
    aren't disturbed. vacuum deletes folders that the newest versions don't use.
    """

    def __init__(self, spark: SparkSession, path: str, buckets: int = 64):
        self.spark, self.path, self.buckets = spark, path.rstrip("/"), buckets

    def bucket(self, key: str = "k") -> Column:
        return F.pmod(F.xxhash64(F.col(key)), F.lit(self.buckets)).cast("int")

    def write(self, index: DataFrame, version: int, held: dict[int, int]) -> None:
        """Write rows by bucket, and a manifest of them and of the buckets held by other versions."""
        at = f"{self.path}/version={version}"
        parts = index.withColumn("bucket", self.bucket()).repartition(self.buckets, "bucket").sortWithinPartitions("bucket", "k", "v")
        parts.write.mode("overwrite").partitionBy("bucket").parquet(at)
        found = {r.bucket for r in self.spark.read.schema("k long, v long, mult long, bucket int").parquet(at).select("bucket").distinct().collect()}  # at most one number a bucket
        rows = {**held, **dict.fromkeys(found, version)}
        self.spark.createDataFrame([(version, json.dumps(rows))], "version int, held string").coalesce(1).write.mode("overwrite").json(f"{self.path}/manifest/{version}")

    def manifest(self, version: int) -> dict[int, int]:
        row = self.spark.read.schema("version int, held string").json(f"{self.path}/manifest/{version}").first()
        return {int(b): v for b, v in json.loads(row.held).items()}

    def create(self, index: DataFrame) -> None:
        self.write(index.select("k", "v", "mult"), 0, {})

    def rows(self, held: dict[int, int]) -> DataFrame:
        """Rows of the buckets of a manifest, read from their folders only."""
        schema = "k long, v long, mult long"
        paths = [f"{self.path}/version={v}/bucket={b}" for b, v in sorted(held.items())]
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    def read(self, version: int) -> DataFrame:
        return self.rows(self.manifest(version))

    def apply(self, inserts: DataFrame, deletes: DataFrame, version: int) -> int:
        """Write this version from the one before and changes (k, v); the number of buckets touched."""
        change = stage(changes(inserts, deletes), "changes")
        touched = {r[0] for r in change.select(self.bucket()).distinct().collect()}
        old = self.manifest(version - 1)
        index = applied(self.rows({b: v for b, v in old.items() if b in touched}), change)
        self.write(index, version, {b: v for b, v in old.items() if b not in touched})
        unstage(change)
        return len(touched)

    def vacuum(self, newest: int, keep: int = 1) -> list[int]:
        """Delete what no version of the ``keep`` newest uses; the versions whose folders went."""
        manifests = [self.manifest(v) for v in range(max(0, newest - keep + 1), newest + 1)]
        used = {v for m in manifests for v in m.values()}
        gone = [v for v in range(max(0, newest - keep + 1)) if v not in used]
        for v in range(max(0, newest - keep + 1)):
            remove(self.spark, f"{self.path}/manifest/{v}")
        for v in gone:
            remove(self.spark, f"{self.path}/version={v}")
        return gone


def advise_indexes(traversals: dict[str, int], removals: dict[str, int], ratio: float = 10.0) -> list[str]:
    """Edge types worth a neighbourhood index: traversed often, removed from rarely."""
    return sorted(e for e, n in traversals.items() if n > 0 and n >= ratio * removals.get(e, 0))


def write_links(df: DataFrame, table: str, buckets: int = 64, path: str | None = None) -> None:
    """A table bucketed and sorted by k, one file a bucket: semijoins of tables bucketed alike need no exchange of
    either. A hub's pairs lie in one bucket, so more buckets don't divide them."""
    writer = df.repartition(buckets, "k").write.bucketBy(buckets, "k").sortBy("k").mode("overwrite")
    (writer.option("path", path) if path else writer).saveAsTable(table)


class StoredGraph:
    """Links read from bucketed tables named prefix_link, as plans need them (see write_links)."""

    def __init__(self, spark: SparkSession, prefix: str):
        self.spark, self.prefix = spark, prefix

    def table(self, name: str) -> str:
        return f"{self.prefix}_{str(name).replace('.', '_').lower()}"

    @classmethod
    def save(cls, graph, names: list[str], prefix: str, buckets: int = 64, path: str | None = None) -> StoredGraph:
        """Write links of a graph; path: a shared folder for them, else the warehouse."""
        out = cls(graph.spark, prefix)
        for n in names:
            write_links(graph.link(n), out.table(n), buckets, path and f"{path}/{out.table(n)}")
        return out

    def link(self, name: str) -> DataFrame:
        if not self.spark.catalog.tableExists(self.table(name)):
            raise KeyError(f"no link {name} under {self.prefix}")
        return self.spark.table(self.table(name))

    def build_inverted(self, name: str, buckets: int = 64, path: str | None = None) -> str:
        """Store the inverse of a forward link, bucketed by its own key, or build it anew; the name of it."""
        other = name.replace(".fwd.", ".inv.")
        if other == name:
            raise KeyError(f"{name} is no forward link")
        at = path or fresh_path(self.spark, "inverted")
        write_links(build_inverted(self.link(name)), self.table(other), buckets, at)
        return other

    def drop(self, name: str) -> None:
        """Drop a stored link; plans that scan it fail from then on."""
        if not self.spark.catalog.tableExists(self.table(name)):
            raise KeyError(f"no link {name} under {self.prefix}")
        self.spark.sql(f"drop table {self.table(name)}")


class TypedLinks:
    """Neighbourhood indexes of all edge types in one folder, partitioned by type: a scan reads its type's files only."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    @classmethod
    def save(cls, graph, names: list[str], path: str) -> TypedLinks:
        for n in names:
            graph.link(n).select("k", "v", F.lit(n).alias("link")).write.mode("append").partitionBy("link").parquet(path)
        return cls(graph.spark, path)

    def link(self, name: str) -> DataFrame:
        return self.spark.read.parquet(self.path).where(F.col("link") == str(name)).select("k", "v")


def link_stats(name: str, flat: DataFrame) -> DataFrame:
    per = flat.groupBy("k").agg(F.count(F.lit(1)).alias("n"))
    return per.agg(F.lit(name).alias("link"), F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("pairs"), F.count(F.lit(1)).alias("keys"), F.max("n").alias("most"))


class Catalog:
    """Counts of links (one aggregation a link), from which sizes of plans are estimated and access paths chosen."""

    def __init__(self, graph, names: list[str]):
        self.stats = {n: link_stats(n, graph.link(n)).first().asDict() for n in dict.fromkeys(names)}

    def pairs(self, name: str) -> float:
        return float(self.stats[name]["pairs"]) if name in self.stats else 1e9

    def per_key(self, name: str) -> float:
        s = self.stats.get(name)
        return s["pairs"] / max(1, s["keys"]) if s else 1e9
