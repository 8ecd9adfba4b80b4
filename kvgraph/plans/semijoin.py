"""Physical forms of the semijoin on flat pair sets, all with the same result.

A right side is merged first (its distinct compared columns), but for ``probe_each``. Context columns (of per-pair
evaluation) must agree where both sides have them; a context that only the right side has is taken over by the left.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..algebra import CONTEXT
from ..store import index_by, stage

HINTS = {"broadcast": "broadcast", "shuffled_hash": "shuffle_hash", "sort_merge": "merge"}
STRATEGIES = ("auto", "probe_each", "broadcast", "shuffled_hash", "sort_merge", "bit_array", "bloom", "bitmap", "index_temp")
#: A right side that is broadcast by demand must be known to be at most this many rows.
BROADCAST_ROWS = 2_000_000
#: Bits of a filter: at most 8 MB, beyond which more candidates pass it, never fewer.
MOST_BITS = 1 << 26
#: Hash functions of the Bloom filter.
HASHES = 4

Watch = Callable[[str, DataFrame], DataFrame]


def unwatched(what: str, df: DataFrame) -> DataFrame:
    return df


def contexts(df: DataFrame) -> list[str]:
    return [c for c in df.columns if CONTEXT.fullmatch(c)]


def semijoin(left: DataFrame, right: DataFrame, on: tuple = ("k", "k"), op: str = "eq", keep: str = "members", strategy: str = "auto", residual: str = "", expand: Callable | None = None, watch: Watch = unwatched) -> DataFrame:
    """Left rows whose compared columns match those of a right row (op "minus": of no right row).

    expand(df, contexts) gives rows a copy for every context they lack; a difference or a comparison needs it where
    the right side alone has a context. watch sees the rows that are tested, by the name of the test.
    """
    on = (on,) if isinstance(on[0], str) else on
    if strategy not in STRATEGIES:
        raise ValueError(f"no strategy {strategy} of the semijoin")
    shared = [c for c in contexts(right) if c in left.columns]
    alone = [c for c in contexts(right) if c not in left.columns]
    if op in ("differs", "lt", "le", "gt", "ge"):
        return compared(left, right, *on[0], op, shared, alone)
    if keep == "pairs":
        good = semijoin(left, right, on, "eq", "members", strategy, residual, expand, watch)
        good = good.select(*contexts(good), "k").distinct()
        return semijoin(left, good, op="eq" if op == "eq" else "minus", expand=expand)
    if alone and (op == "minus" or residual):
        left, shared, alone = expand(left, alone), contexts(right), []
    marks = [f"__m{i}" for i in range(len(on))]
    theirs = [c for c in right.columns if residual and c not in contexts(right)]
    values = right.select(*contexts(right), *(F.col(rc).alias(m) for m, (_, rc) in zip(marks, on, strict=True)), *(F.col(c).alias(f"r_{c}") for c in theirs)).dropna(subset=marks)
    if strategy != "probe_each":
        values = values.distinct()
    if alone:
        test, values = matches(values.distinct(), on, marks, shared)
        return watch("tests", left).join(values, test).select(*alone, *left.columns)  # the left rows of every context
    lc = on[0][0]
    if len(on) == 1 and not shared and not residual and left.schema[lc].dataType == values.schema[marks[0]].dataType:
        if strategy in ("bit_array", "bloom") and op == "eq":
            values = stage(values, "values")
            left = filtered(watch("filter", left), values, lc, HASHES if strategy == "bloom" else 1)
        if strategy == "bitmap" and left.schema[lc].dataType.typeName() in ("long", "integer", "short", "byte"):
            return bitmaps(left, values, lc, op, watch)
    if strategy == "index_temp":
        left = index_by(left, [a for a, _ in on])
    if strategy == "broadcast":
        values = stage(values, "values")
        if values.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS:
            strategy = "shuffled_hash"
    if strategy in HINTS:
        values = values.hint(HINTS[strategy])
    if strategy == "probe_each" and op == "eq":
        return probed(left, watch("tests", values), on, marks, shared, residual)
    test, values = matches(values, on, marks, shared, residual)
    return watch("tests", left).join(values, test, "left_semi" if op == "eq" else "left_anti")


def matches(values: DataFrame, on: tuple, marks: list[str], shared: list[str], residual: str = "") -> tuple[Column, DataFrame]:
    """The test that a left row meets a right one, and the right rows with names of their own."""
    names = {c: f"__c_{c}" for c in shared}
    test = F.lit(True)
    for m, (a, _) in zip(marks, on, strict=True):
        test &= F.col(a) == F.col(m)
    for c, other in names.items():
        test &= F.col(c) == F.col(other)
    return test & F.expr(residual) if residual else test, values.withColumnsRenamed(names)


def probed(left: DataFrame, values: DataFrame, on: tuple, marks: list[str], shared: list[str], residual: str) -> DataFrame:
    """Every member of every right collection is looked up on the left; what was found several times is told apart once."""
    keys = [a for a, _ in on]
    have = left.select(*shared, *keys).distinct() if not residual else left.distinct()
    test, values = matches(values, on, marks, shared, residual)
    found = values.join(have, test).select(*have.columns).distinct()
    return found if residual else left.join(found, [*shared, *keys], "left_semi").select(*left.columns)


def compared(left: DataFrame, right: DataFrame, lc: str, rc: str, op: str, shared: list[str], alone: list[str]) -> DataFrame:
    """Is there any right value that differs, or lies beyond? Least and greatest of the right values tell.

    The right side becomes one row a context. Without contexts that is a single row.
    """
    ctx = contexts(right)
    one = right.where(F.col(rc).isNotNull()).groupBy(*ctx).agg(F.min(rc).alias("__lo"), F.max(rc).alias("__hi"))
    x = F.col(lc)
    test = {"differs": (x != F.col("__lo")) | (x != F.col("__hi")), "lt": x < F.col("__hi"), "le": x <= F.col("__hi"), "gt": x > F.col("__lo"), "ge": x >= F.col("__lo")}[op]
    if shared:
        return left.join(one, shared).where(test).select(*alone, *left.columns)
    return left.crossJoin(F.broadcast(one) if not ctx else bounded(one)).where(test).select(*alone, *left.columns)


#: Contexts that rows without one are repeated for, at most.
MOST_CONTEXTS = 100_000


def bounded(df: DataFrame) -> DataFrame:
    """A broadcast of rows counted first; every left row meets each of them, which is what was asked for."""
    df = stage(df, "contexts")
    if df.limit(MOST_CONTEXTS + 1).count() > MOST_CONTEXTS:
        raise ValueError(f"a set that doesn't depend on the pair would be repeated for more than {MOST_CONTEXTS} pairs")
    return F.broadcast(df)


def positions(value: Column, bits: int, hashes: int) -> list[Column]:
    return [F.pmod(F.xxhash64(F.lit(i), value), F.lit(bits)) for i in range(hashes)]


def filtered(left: DataFrame, values: DataFrame, lc: str, hashes: int) -> DataFrame:
    """Left rows all of whose hashed positions have their bit set in a bit array of the right values (staged); false
    hits are possible, misses aren't. One hash: a plain bit array; more: a Bloom filter. The array has about ten
    bits a value and reaches the tasks as the value of a scalar subquery."""
    n = values.limit(MOST_BITS).count()
    bits = min(MOST_BITS, max(1 << 12, 1 << (10 * n).bit_length()))
    words = bits // 64
    at = values.select(F.explode(F.array(*positions(F.col("__m0"), bits, hashes))).alias("at"))
    used = at.groupBy(F.expr("at div 64").alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at % 64 as int))")).alias("bits"))
    dense = values.sparkSession.range(words).join(used, F.col("id") == F.col("word"), "left").select("id", F.coalesce("bits", F.lit(0)).cast("long").alias("bits"))
    array = stage(dense.agg(F.transform(F.sort_array(F.collect_list(F.struct("id", "bits"))), lambda x: x["bits"]).alias("words")), "bits")  # one row
    held = array.scalar()
    test = F.lit(True)
    for p in positions(F.col(lc), bits, hashes):
        test &= F.getbit(F.get(held, F.floor(p / 64).cast("int")), (p % 64).cast("int")) == 1
    return left.where(F.col(lc).isNotNull() & test)


def words_of(df: DataFrame, keys: list[str], member: str) -> DataFrame:
    """Bitmaps of 64 ids a row: (keys, __w, __bits). Integer ids."""
    word, place = F.shiftright(F.col(member).cast("long"), 6), F.col(member).cast("long").bitwiseAND(F.lit(63)).cast("int")
    rows = df.where(F.col(member).isNotNull()).select(*keys, word.alias("__w"), place.alias("__p"))
    return rows.groupBy(*keys, "__w").agg(F.bit_or(F.expr("shiftleft(1L, __p)")).alias("__bits"))


def bitmaps(left: DataFrame, values: DataFrame, lc: str, op: str, watch: Watch) -> DataFrame:
    """Intersection, or difference, on bitmaps. The right collections are merged into one bitmap. Left collections
    of (k, v) become bitmaps too, and whole words are combined by AND, or AND NOT; other left rows test their bit."""
    theirs = words_of(values, [], "__m0")
    if lc == "v" and left.columns == ["k", "v"]:
        ours = watch("tests", words_of(left, ["k"], "v"))
        both = ours.join(theirs.withColumnRenamed("__bits", "__other"), "__w", "inner" if op == "eq" else "left")
        kept = F.col("__bits").bitwiseAND(F.col("__other")) if op == "eq" else F.col("__bits").bitwiseAND(F.bitwise_not(F.coalesce("__other", F.lit(0).cast("long"))))
        bits = both.select("k", "__w", kept.alias("__kept")).where("__kept <> 0")
        places = F.filter(F.sequence(F.lit(0), F.lit(63)), lambda i: F.getbit(F.col("__kept"), i) == 1)
        members = bits.select("k", "__w", F.explode(places).alias("__p"))
        out = members.select("k", (F.col("__w") * 64 + F.col("__p")).cast(left.schema["v"].dataType).alias("v"))
        return out if op == "eq" else out.union(left.where("v is null"))
    placed = watch("tests", left).withColumn("__w", F.shiftright(F.col(lc).cast("long"), 6)).withColumn("__p", F.col(lc).cast("long").bitwiseAND(F.lit(63)).cast("int"))
    both = placed.join(theirs, "__w", "inner" if op == "eq" else "left")
    hit = F.getbit(F.coalesce("__bits", F.lit(0).cast("long")), F.coalesce("__p", F.lit(0))) == 1
    return both.where(hit if op == "eq" else ~hit | F.col(lc).isNull()).select(*left.columns)
