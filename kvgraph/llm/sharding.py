"""Sharding by a communication matrix of hypergeometric counts [DataFrame operations only].

Rows lie in P parts, classes of a keyed hash, and go to S shards of exact sizes. Under a uniform shuffle the
number of rows that part p sends to shard s is multivariate hypergeometric; the P x S matrix is drawn
first, from the parts' sizes alone. Every part then permutes its rows and deals them out by its line of the
matrix, and every shard permutes what it got; then the texts go to their places and each shard is written. Shard sizes differ by one row at most (law ``rows``). Parts and both
permutations depend on the rows alone, not on where they lie, so reruns agree. A part is no task: ranks come from
range partitions, of which a part may have several.

Defined cases: null text counts 0 bytes and crc32 0; rows that repeat are separate rows, told apart by a number;
null ids are one value among others; an empty table gives no rows; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import json
import math
import random
from itertools import accumulate

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..store import fresh_path, remove, write_released
from .common import range_prefix, stage


def hypergeometric(rng: random.Random, good: int, bad: int, draws: int) -> int:
    """How many good ones are among draws without replacement: exact inversion from the mode outwards.

    The chance of the mode comes from log-gammas, its neighbours' from the ratio of successive terms.
    """
    low, high = max(0, draws - bad), min(good, draws)
    if low >= high:
        return low
    lg = math.lgamma
    choose = lambda n, k: lg(n + 1) - lg(k + 1) - lg(n - k + 1)
    mode = min(high, max(low, (draws + 1) * (good + 1) // (good + bad + 2)))
    p = math.exp(choose(good, mode) + choose(bad, draws - mode) - choose(good + bad, draws))
    u = rng.random() - p
    up, down, pu, pd = mode, mode, p, p
    while u > 0 and (up < high or down > low):
        if up < high:
            pu *= (good - up) * (draws - up) / ((up + 1) * (bad - draws + up + 1))
            up += 1
            u -= pu
            if u <= 0:
                return up
        if down > low:
            pd *= down * (bad - draws + down) / ((good - down + 1) * (draws - down + 1))
            down -= 1
            u -= pd
            if u <= 0:
                return down
        if pu < 1e-300 and pd < 1e-300:
            break
    return mode


def communication_matrix(rows: list[int], shards: list[int], seed: int) -> list[list[int]]:
    """Counts from partition p (rows[p] rows) to shard s (shards[s] rows), with both margins exact."""
    rng, room, out = random.Random(seed), list(shards), []
    for n in rows:
        line, left, total = [], n, sum(room)
        for m in room:
            total -= m
            k = hypergeometric(rng, m, total, left)
            line.append(k)
            left -= k
        room = [m - k for m, k in zip(room, line, strict=True)]
        out.append(line)
    return out


#: Numbers in the matrix at most: parts are as many as fit, whatever the number of partitions.
MOST_CELLS = 1 << 16
#: Repeated rows are numbered in runs of this length, so that no task writes out a hot row's copies alone.
RUN = 4096
#: Turns in which shards are written.
ROUNDS = 4


def shard_rows(docs: DataFrame, shards: int = 8, seed: int = 17, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, shard, slot, text: the rows themselves, each in its place. Slots are 0, 1, ... in a
    uniformly random order in each shard. Places are drawn over digests of the rows, so texts move once to get theirs."""
    if not 1 <= shards <= MOST_CELLS:
        raise ValueError(f"1 to {MOST_CELLS} shards")
    spark = docs.sparkSession
    whole = F.concat(F.coalesce(F.sha2(F.col(text_col), 256), F.lit("-")), F.coalesce(F.concat(F.lit("="), F.col(id_col).cast("string")), F.lit("-")))
    rows = docs.select(F.unhex(F.sha2(whole, 256)).alias("mark"), F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    # Rows alike in id and text are counted, then numbered, in runs: no window holds a hot row's copies.
    counted = stage(rows.groupBy("mark").agg(F.count(F.lit(1)).alias("copies")), "counted")
    runs = counted.select("*", F.explode(F.sequence(F.lit(0), F.expr(f"cast((copies - 1) div {RUN} as int)"))).alias("run"))
    spread = runs.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "mark", "run")
    each = spread.select("mark", F.explode(F.sequence(F.col("run").cast("long") * RUN, F.least(F.col("copies"), (F.col("run").cast("long") + 1) * RUN) - 1)).alias("copy"))
    parts = max(1, min(1024, MOST_CELLS // shards))
    key = lambda n: F.xxhash64(F.lit(seed + n), "mark", "copy")
    keyed = each.withColumn("k1", key(0)).withColumn("k2", key(1)).withColumn("pid", F.pmod(key(2), F.lit(parts)).cast("int"))
    dealt = range_prefix(keyed, [F.col("pid"), F.col("k1"), F.col("mark"), F.col("copy")], {}, rank="at", name="dealt")
    dealt = stage(dealt, "ranked")
    counts = {r.pid: r.n for r in dealt.groupBy("pid").agg(F.count(F.lit(1)).alias("n")).collect()}  # one number a part
    total, used = sum(counts.values()), sorted(counts)
    sizes = [total // shards + (s < total % shards) for s in range(shards)]
    matrix = communication_matrix([counts[p] for p in used], sizes, seed)
    lines, before = [], 0
    for p, line in zip(used, matrix, strict=True):
        for s, n in enumerate(line):
            if n:
                lines.append({"p": p, "s": s, "lo": before, "hi": before + n})
            before += n
    kind = "array<struct<p:int,s:int,lo:bigint,hi:bigint>>"
    deal = spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(lines)), kind)))  # MOST_CELLS rows at most
    sent = dealt.join(F.broadcast(deal), (F.col("pid") == F.col("p")) & (F.col("at") >= F.col("lo")) & (F.col("at") < F.col("hi")))
    # The second permutation orders each shard by another key; its start is known from the exact sizes.
    starts = F.array(*(F.lit(x).cast("long") for x in accumulate([0, *sizes[:-1]])))
    placed = range_prefix(sent.select("mark", "copy", F.col("s").alias("shard"), "k2"), [F.col("shard"), F.col("k2"), F.col("mark"), F.col("copy")], {}, rank="pos", name="placed")
    placed = placed.select("mark", "copy", "shard", (F.col("pos") - F.element_at(starts, F.col("shard") + 1)).cast("long").alias("slot"))
    # Copies are alike, so one text serves the places of all; a hot row's places are met run by run.
    texts = rows.groupBy("mark").agg(F.first("doc_id").alias("doc_id"), F.first("text").alias("text"))
    hot = counted.where(F.col("copies") > RUN)
    if hot.isEmpty():
        found = placed.join(texts, "mark")
    else:
        each_run = runs.where(F.col("copies") > RUN).select("mark", "run").join(texts, "mark")
        theirs = placed.join(hot, "mark", "left_semi").withColumn("run", F.expr(f"cast(copy div {RUN} as int)"))
        found = placed.join(hot, "mark", "left_anti").join(texts, "mark").unionByName(theirs.join(each_run, ["mark", "run"]).drop("run"))
    size = (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long")
    return found.select("doc_id", size.alias("size"), F.coalesce(F.crc32("text"), F.lit(0)).cast("long").alias("text_crc32"), "shard", "slot", "text")


def write_shards(docs: DataFrame, path: str, shards: int = 8, seed: int = 17, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Write every row (doc_id, slot, text) to the folder of its shard, shard=0, shard=1, ..., in files that hold a
    stretch of slots each, in order. A shard's rows are cut into stretches, so it has as many tasks as it needs.

    Shards are laid out in ROUNDS turns, and what a turn has written is deleted where it came from: texts lie on disk
    about twice at most.
    """
    spark, parts = docs.sparkSession, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = shard_rows(docs, shards, seed, id_col, text_col).select("doc_id", "slot", "text", "shard", F.expr(f"shard % {ROUNDS}").alias("turn"))
    waiting, most = fresh_path(spark, "waiting"), max(1, -(-docs.count() // shards))
    write_released(rows, waiting, "turn")
    for turn in range(ROUNDS):
        held = spark.read.schema(rows.schema).parquet(waiting).where(F.col("turn") == turn).drop("turn")
        mine = max(1, -(-(shards - turn) // ROUNDS))
        each = max(1, parts // mine)  # stretches a shard; its slots are below most
        stretch = F.expr(f"cast(shard div {ROUNDS} * {each} + slot * {each} div {most} as int)")
        laid = held.repartitionById(parts, stretch) if mine <= parts else held.repartition(parts, "shard")
        write_released(laid.sortWithinPartitions("shard", "slot"), path, "shard", mode="append" if turn else "error")
        remove(spark, f"{waiting}/turn={turn}")
    remove(spark, waiting)


def read_shards(spark: SparkSession, path: str, id_type: str = "bigint") -> DataFrame:
    """doc_id, slot, text, shard of the rows that write_shards wrote."""
    return spark.read.schema(f"doc_id {id_type}, slot bigint, text string, shard int").parquet(path)
