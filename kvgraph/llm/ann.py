"""Nearest neighbours by inner product from several shifted Hilbert orderings.

Equal vectors are one node with its least ids. Each ordering projects vectors by its own random frame to a few
dimensions, shifts and quantises them, and sorts by the position on a Hilbert curve; the sort is a range
partitioning with global ranks, and ranks fall into blocks. A query meets its own block and the two beside
it in every ordering; what it meets is merged by score and, where scores tie, by smaller ids, with the scores that the result has. (Vectors that aren't all
of one length get one more coordinate that makes them so: nearest by angle is then largest by product.)

The orderings alone find 0.94 of the neighbours of vectors without structure (51 282 in 64 dimensions), all
of those of clustered ones. An exact check follows (``check=False`` leaves it out): blocks of the first ordering have a centre and a radius, a query's product with
anything in a block is at most its product with the centre plus radius times its length, and only blocks that
may beat the last of its merged neighbours are scanned. On clustered vectors that is a few blocks; on
directions without structure, where no curve keeps neighbours together, it is most of them.

Defined cases: vectors that are null, empty, zero, hold null or non-finite components, have no id, or have
another length than the commonest one take no part; ties go to smaller ids; a query with fewer candidates
gets all of them; ids must be unique; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import range_prefix, stage

ORDERINGS, DIMS, BITS, BLOCK = 16, 8, 7, 1024
#: Block summaries that a task holds at most, in number and in bytes of their centres; beyond that blocks are larger.
MOST_BLOCKS, MOST_CENTRES = 1 << 16, 64 << 20
QUERIES_AT_ONCE = 20_000


def hilbert(x: np.ndarray, bits: int) -> np.ndarray:
    """Positions on the Hilbert curve of rows of x (integers of ``bits`` bits), as int64; columns x bits <= 62."""
    x = x.astype(np.int64).copy()
    dims = x.shape[1]
    q = 1 << (bits - 1)
    while q > 1:  # undo the rotations, from the coarsest cell inwards
        low = q - 1
        for i in range(dims):
            on = (x[:, i] & q) != 0
            swap = np.where(on, 0, (x[:, 0] ^ x[:, i]) & low)
            x[:, 0] ^= np.where(on, low, swap)
            x[:, i] ^= swap
        q >>= 1
    for i in range(1, dims):  # Gray code
        x[:, i] ^= x[:, i - 1]
    flip = np.zeros(len(x), np.int64)
    q = 1 << (bits - 1)
    while q > 1:
        flip ^= np.where((x[:, -1] & q) != 0, q - 1, 0)
        q >>= 1
    x ^= flip[:, None]
    key = np.zeros(len(x), np.int64)
    for b in range(bits - 1, -1, -1):
        for i in range(dims):
            key = (key << 1) | ((x[:, i] >> b) & 1)
    return key


class Orderings:
    """Random frames and shifts, the same for a seed whatever the data."""

    def __init__(self, width: int, longest: float, count: int = ORDERINGS, dims: int = DIMS, bits: int = BITS, seed: int = 3):
        rng = np.random.default_rng(seed)
        self.bits, self.longest = bits, longest
        dims = min(dims, width + 1)
        self.frames = [np.linalg.qr(rng.normal(size=(width + 1, dims)))[0] for _ in range(count)]
        self.shifts = rng.random((count, dims))
        self.reach = 3 * longest / np.sqrt(width)

    def keys(self, x: np.ndarray) -> np.ndarray:
        """Rows of x to (rows, orderings) keys."""
        fill = np.sqrt(np.maximum(0, self.longest**2 - (x * x).sum(1)))
        full = np.concatenate([x, fill[:, None]], axis=1)
        cells = 1 << self.bits
        out = [hilbert(np.clip((full @ f / self.reach + 1) / 2 * (cells - cells / 4) + s * cells / 4, 0, cells - 1), self.bits) for f, s in zip(self.frames, self.shifts, strict=True)]
        return np.stack(out, axis=1)


def matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    return np.asarray(column.flatten(), np.float64).reshape(n, -1) if n else np.empty((0, 0))


def exact(x: np.ndarray, i: np.ndarray, y: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Products of rows i of x with rows j of y, summed in the order of the components as the result is."""
    out = np.zeros(len(i))
    for c in range(x.shape[1]):
        out += x[i, c] * y[j, c]
    return out


def met(keep: int):
    """For a block's rows (role 0: candidates, 1: queries): the best ``keep`` candidates of each query, and no worse than its floor.

    A matrix product finds what may be among them, to within its rounding; exact scores, then smaller nodes, decide.
    """

    def run(t: pa.Table) -> pa.Table:
        role = np.asarray(t.column("role"))
        data, asked = np.flatnonzero(role == 0), np.flatnonzero(role == 1)
        node, floor = np.asarray(t.column("node")), np.asarray(t.column("floor"))
        qs, cs, ss = [], [], []
        if len(data) and len(asked):
            x = matrix(t.column("emb"))
            d, k = x[data], min(keep, len(data))
            longest = np.sqrt((d * d).sum(1).max())
            for lo in range(0, len(asked), 2048):
                some = asked[lo : lo + 2048]
                s = x[some] @ d.T
                margin = 8 * (x.shape[1] + 2) * np.finfo(float).eps * longest * np.sqrt((x[some] ** 2).sum(1))
                least = np.maximum(np.partition(s, len(data) - k, axis=1)[:, len(data) - k], floor[some]) - margin
                i, j = np.nonzero(s >= least[:, None])
                e, c = exact(x, some[i], d, j), node[data[j]]
                order = np.lexsort((c, -e, i))
                i, e, c = i[order], e[order], c[order]
                ok = (np.arange(len(i)) - np.searchsorted(i, i) < k) & (e >= floor[some[i]])
                qs.append(node[some[i[ok]]])
                cs.append(c[ok])
                ss.append(e[ok])
        cat = lambda a, kind: pa.array(np.concatenate(a) if a else [], kind)
        return pa.table({"q": cat(qs, pa.int64()), "c": cat(cs, pa.int64()), "s": cat(ss, pa.float64())})

    return run


MET = "q long, c long, s double"


def merged(found: DataFrame, keep: int) -> DataFrame:
    best = found.groupBy("q", "c").agg(F.max("s").alias("s"))
    return best.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("s"), "c"))).where(F.col("r") <= keep)


def nearest(vectors: DataFrame, every: int = 20, k: int = 20, check: bool = True, orderings: int = ORDERINGS, block: int = BLOCK, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest of every vector whose id is divisible by ``every``.

    check=False gives what the orderings find by themselves.
    """
    ids, emb = F.col("vec_id"), F.col("emb")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).alias("emb")).where(ids.isNotNull() & emb.isNotNull() & (F.size(emb) > 0))
    inner = rows.schema["emb"].dataType.elementType.typeName()
    if inner not in ("float", "double"):
        rows = rows.select("vec_id", emb.cast("array<double>").alias("emb"))
    kind = f"array<{inner if inner in ('float', 'double') else 'double'}>"
    rows = rows.where(F.forall(emb, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(emb, lambda x: x != 0))
    widths = rows.groupBy(F.size("emb").alias("w")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), F.desc("w")).first()
    if widths is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    rows = rows.where(F.size("emb") == widths.w)
    queries = rows.where(ids % every == 0)

    # A node is a distinct vector; k + 1 of its ids can be wanted at most. The limit acts before the exchange.
    least = rows.withColumn("r", F.row_number().over(Window.partitionBy("emb").orderBy("vec_id"))).where(F.col("r") <= k + 1)
    nodes = least.groupBy("emb").agg(F.min("vec_id").alias("node"), F.sort_array(F.collect_list("vec_id")).alias("ids"))
    asks = queries.groupBy("emb").agg(F.lit(True).alias("asks"))
    nodes = stage(nodes.join(asks, "emb", "left").select("node", "emb", "ids", F.coalesce("asks", F.lit(False)).alias("asks")), "nodes")
    square = F.aggregate("emb", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    longest, n = nodes.agg(F.sqrt(F.max(square)), F.count(F.lit(1))).first()
    curve = Orderings(widths.w, longest, orderings)

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if len(b):
                keys = curve.keys(matrix(b.column(1)))
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.asarray(b.column(0)), keys.shape[1])), pa.array(np.tile(np.arange(keys.shape[1], dtype=np.int32), len(keys))), pa.array(keys.ravel())], ["node", "m", "key"])

    keys = nodes.select("node", "emb").mapInArrow(keyed, "node long, m int, key long")
    size = max(block, -(-n // min(MOST_BLOCKS, max(1, MOST_CENTRES // (8 * widths.w)))))
    placed = range_prefix(keys, [F.col("m"), F.col("key"), F.col("node")], {}, rank="pos", name="curve")
    placed = stage(placed.select("node", "m", F.expr(f"cast((pos % {n}) div {size} as int)").alias("b")), "placed")  # each ordering has n places

    keep = k + 1  # nodes, the query's own among them
    full = placed.join(nodes.select("node", "emb", "asks"), "node")
    none = F.lit(float("-inf"))
    sent = full.select("m", "b", F.lit(0).alias("role"), "node", "emb", none.alias("floor")).union(full.where("asks").select("m", F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"), F.lit(1), "node", "emb", none))
    found = stage(merged(sent.groupBy("m", "b").applyInArrow(met(keep), MET), keep), "met")

    if check:
        first = placed.where("m = 0").join(nodes.select("node", "emb", "asks"), "node")

        def summed(t: pa.Table) -> pa.Table:
            x = matrix(t.column("emb"))
            centre = x.mean(0)
            return pa.table({"b": t.column("b")[:1], "centre": pa.array([centre]), "radius": [float(np.sqrt(((x - centre) ** 2).sum(1).max()) * (1 + 1e-12))]})

        blocks = first.select("b", "emb").groupBy("b").applyInArrow(summed, "b int, centre array<double>, radius double").collect()  # MOST_BLOCKS at most
        numbers, centres, radii = np.array([r.b for r in blocks], np.int32), np.array([r.centre for r in blocks]), np.array([r.radius for r in blocks])
        reach = np.sqrt((centres * centres).sum(1)) + radii if len(blocks) else radii
        floors = found.where(F.col("r") == k + 1).select(F.col("q"), F.col("s").alias("floor"))
        waiting = nodes.where("asks").select("node", "emb").join(floors, F.col("node") == F.col("q"), "left").select("node", "emb", F.coalesce("floor", none).alias("floor"))

        def open_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                if not len(b):
                    continue
                for lo in range(0, len(b), 256):
                    part = b.slice(lo, 256)
                    x, floor = matrix(part.column(1)), np.asarray(part.column(2))
                    length = np.sqrt((x * x).sum(1))[:, None]
                    most = x @ centres.T + length * radii + 1e-9 * np.maximum(1, length * reach)
                    i, j = np.nonzero(most >= floor[:, None])
                    yield pa.RecordBatch.from_arrays([pa.array(numbers[j]), part.column(0).take(pa.array(i)), part.column(1).take(pa.array(i)), part.column(2).take(pa.array(i))], ["b", "node", "emb", "floor"])

        left = stage(waiting.mapInArrow(open_blocks, f"b int, node long, emb {kind}, floor double"), "open")
        # A block goes out only if a query waits for it, and once for each QUERIES_AT_ONCE of those.
        parts = F.broadcast(left.groupBy("b").agg(F.ceil(F.count(F.lit(1)) / QUERIES_AT_ONCE).alias("parts")))  # MOST_BLOCKS rows at most
        scan = left.join(parts, "b").select("b", F.pmod(F.xxhash64("node"), F.col("parts")).alias("part"), F.lit(1).alias("role"), "node", "emb", "floor")
        scan = scan.union(first.join(parts, "b").select("b", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), F.lit(0), "node", "emb", none))
        found = stage(merged(found.select("q", "c", "s").union(scan.groupBy("b", "part").applyInArrow(met(keep), MET)), keep), "checked")

    # The score of the result is summed in the order of the components, in double precision.
    one = nodes.select(F.col("node").alias("q"), F.col("emb").alias("x"))
    two = nodes.select(F.col("node").alias("c"), F.col("emb").alias("y"), "ids")
    product = F.aggregate(F.zip_with("x", "y", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, v: a + v)
    scored = found.select("q", "c").join(one, "q").join(two, "c").select("q", product.alias("score"), F.explode("ids").alias("vec_id"))
    ranked = scored.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "vec_id"))).where(F.col("r") <= k + 1)
    lists = ranked.groupBy("q").agg(F.sort_array(F.collect_list(F.struct("r", "vec_id", "score"))).alias("best"))
    own = queries.join(one, F.col("emb") == F.col("x")).select(F.col("vec_id").alias("query_id"), "q").join(lists, "q")
    own = own.select("query_id", F.slice(F.filter("best", lambda e: e["vec_id"] != F.col("query_id")), 1, k).alias("best"))
    return own.select("query_id", F.posexplode("best").alias("i", "e")).select("query_id", (F.col("i") + 1).alias("rank"), "e.vec_id", "e.score")


ORACLE = """
with v as (select vec_id, embedding as e from embeddings where embedding is not null and vec_id is not null and len(embedding) > 0
  and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0),
s as (select q.vec_id as query_id, c.vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda z: cast(z[1] as double) * cast(z[2] as double))) as score
  from v q join v c on q.vec_id % 20 = 0 and q.vec_id <> c.vec_id and len(q.e) = len(c.e)),
r as (select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from s)
select query_id, cast(rank as integer) as rank, vec_id, score from r where rank <= 20
"""
