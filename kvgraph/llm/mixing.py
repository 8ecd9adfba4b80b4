"""Mixing sources to target weights by weighted fair queueing [DataFrame operations only].

Every document joins its source's queue in a shuffled order and gets a virtual finish time: the tokens its
source has sent by its end, over the source's target. One global range sort by that time, cut where the
running total reaches the budget, serves each source in proportion to its target. Queues repeat, up to
``max_epochs`` times, where a target is larger than its source.

Defined cases: null text has size 0; null sources form one source, last in order; rows of size 0 are never
taken; a source of size 0 has target 0; an empty table gives an empty plan; rows that repeat, id included,
are separate rows; other columns of the input are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, range_prefix, stage


def word_count(text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sources: DataFrame, weights: tuple[int, ...], max_epochs: int) -> tuple[DataFrame, int]:
    """(source, source_size, rank, start, weight, target), staged; and the budget.

    Shares follow the weights; a share above max_epochs times its source is cut to that, and the excess is
    dealt by weight among the rest, until none is above. Each round reads two sums from the sources' table.
    """
    ranked = range_prefix(sources, [F.asc_nulls_last("source")], {"__upto": "source_size"}, rank="rank", name="sources")
    weight = F.element_at(F.array(*(F.lit(w) for w in weights)), (F.col("rank") % len(weights) + 1).cast("int"))
    ranked = stage(ranked.select("source", "source_size", "largest", "rank", (F.col("__upto") - F.col("source_size")).alias("start"), weight.cast("long").alias("weight")), "weighed")
    exact = lambda c: F.col(c).cast("decimal(38,0)")
    total, rest = ranked.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(0))).first()
    left = total
    while rest:
        above = exact("source_size") * max_epochs * F.lit(rest) <= exact("weight") * F.lit(left)
        held, still = ranked.agg(F.sum(F.when(above, F.col("source_size") * max_epochs).otherwise(0)), F.sum(F.when(above, 0).otherwise(F.col("weight")))).first()
        if (total - held, still) == (left, rest):
            break
        left, rest = total - held, still
    cut = F.lit(True) if not rest else exact("source_size") * max_epochs * F.lit(rest) <= exact("weight") * F.lit(left)
    target = F.when(cut, (F.col("source_size") * max_epochs).cast("double")).otherwise(F.lit(float(left)) * F.col("weight") / F.lit(float(rest or 1)))
    return stage(ranked.withColumn("target", target), "targets"), total


def mix(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), max_epochs: int = 3, seed: str = "mix", id_col: str = "doc_id", source_col: str = "source", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, taken (tokens, repeats counted),
    copies, finish (virtual time of its first copy), text_hash (tells rows of one id apart).

    weights repeat over the sources in code-point order, null last.
    """
    sized = stage(docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(text_col).alias("size"), F.xxhash64(text_col).alias("text_hash")), "sized")
    sources, budget = source_targets(sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.max("size").alias("largest")), weights, max_epochs)
    # Sources are joined by value, null with null; AQE splits a hot one.
    joined = sized.withColumnRenamed("source", "__s").join(sources, F.col("__s").eqNullSafe(F.col("source")), "inner").drop("__s")
    joined = joined.withColumn("key", F.md5(F.concat(F.lit(seed + ":"), F.coalesce(F.col("doc_id").cast("string"), F.lit("null")))))
    queue = range_prefix(joined, [F.col("rank"), F.col("key"), F.col("doc_id"), F.col("size"), F.col("text_hash")], {"upto": "size"}, rank="row", name="queues")
    queue = stage(queue.withColumn("upto", F.col("upto") - F.col("start")).select("row", "doc_id", "source", "size", "source_size", "target", "rank", "key", "upto", "text_hash"), "queued")
    # Past virtual time 1 plus the longest overrun of any source, the budget is surely spent.
    slack = sources.where("target > 0").agg(F.max(F.col("largest") / F.col("target"))).first()[0] or 0.0
    items = queue.where("size > 0 and target > 0").select("*", F.explode(F.sequence(F.lit(0), F.lit(max_epochs - 1))).alias("epoch"))
    items = items.withColumn("finish", (F.col("upto") + F.col("epoch") * F.col("source_size")).cast("double") / F.col("target")).where(F.col("finish") <= 1.0 + slack)
    served = range_prefix(items.select("row", "rank", "epoch", "key", "doc_id", "size", "finish"), [F.col("finish"), F.col("rank"), F.col("epoch"), F.col("key"), F.col("doc_id"), F.col("row")], {"sent": "size"}, name="served")
    served = served.where(F.col("sent") <= budget).groupBy("row").agg(F.sum("size").alias("taken"), F.count(F.lit(1)).alias("copies"), F.min("finish").alias("finish"))
    return queue.join(served, "row", "left").select("doc_id", "source", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), F.coalesce("copies", F.lit(0)).cast("int").alias("copies"), "finish", "text_hash")


def apply_mix(docs: DataFrame, plan: DataFrame, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text") -> DataFrame:
    """The mixed corpus: every document as often as the plan of mix takes it, columns as they came.

    Rows and plan meet by id, source and text, and rows that share all of these one by one.
    """
    # Struct keys hold null equal to null, in joins as in windows.
    row, item = Window.partitionBy("__row").orderBy("__row"), Window.partitionBy("__item").orderBy(F.desc("__copies"))
    taken = plan.where("copies > 0").select(F.struct("doc_id", "source", "text_hash").alias("__item"), F.col("copies").alias("__copies")).withColumn("__i", F.row_number().over(item))
    rows = docs.withColumn("__row", F.struct(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), F.xxhash64(text_col).alias("text_hash"))).withColumn("__r", F.row_number().over(row))
    joined = rows.join(taken, (F.col("__row") == F.col("__item")) & (F.col("__r") == F.col("__i")))
    return joined.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies")))).select(*docs.columns)


ORACLE = r"""
with recursive d as (
  select doc_id, source, cast(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) as bigint) as size from documents),
s as (select source, cast(sum(size) as bigint) as source_size from d group by source),
r as (select source, source_size, row_number() over (order by source nulls last) - 1 as rank from s),
w as (select *, 1 + rank % 3 as weight, coalesce(sum(source_size) over (order by rank rows between unbounded preceding and 1 preceding), 0) as start from r),
lam(i, rem, wsum) as (
  select 0, cast((select sum(source_size) from w) as hugeint), cast((select sum(weight) from w) as hugeint)
  union all
  select i + 1,
    cast((select sum(source_size) from w) - (select coalesce(sum(3 * source_size), 0) from w where cast(3 * source_size as hugeint) * lam.wsum <= cast(weight as hugeint) * lam.rem) as hugeint),
    cast((select coalesce(sum(weight), 0) from w where cast(3 * source_size as hugeint) * lam.wsum > cast(weight as hugeint) * lam.rem) as hugeint)
  from lam where i < 60),
fin as (select rem, wsum from lam where i = 60),
t as (select w.*, case when cast(3 * source_size as hugeint) * wsum <= cast(weight as hugeint) * rem then cast(3 * source_size as double)
      else cast(rem as double) * weight / cast(wsum as double) end as target from w, fin),
q as (select d.doc_id, d.size, t.source_size, t.target, t.rank, md5('mix:' || coalesce(cast(d.doc_id as varchar), 'null')) as key
      from d join t on d.source is not distinct from t.source),
c as (select *, sum(size) over (partition by rank order by key, doc_id, size rows unbounded preceding) as upto from q),
i as (select c.*, e.epoch, cast(upto + epoch * source_size as double) / target as finish from c, (values (0), (1), (2)) e(epoch) where size > 0 and target > 0),
g as (select *, sum(size) over (order by finish, rank, epoch, key, doc_id rows unbounded preceding) as sent from i),
k as (select doc_id, sum(size) as taken from g where sent <= (select sum(source_size) from w) group by doc_id)
select q.doc_id, q.size, cast(q.source_size as bigint) as source_size, q.target, cast(coalesce(k.taken, 0) as bigint) as taken from q left join k using (doc_id)
"""
