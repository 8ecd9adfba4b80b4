"""Plans to DataFrames. Every semijoin is an equi left-semi (or anti) join of flat sets, or a scalar comparison.

Per-pair evaluation is lifted: rows that depend on the pair carry a context column, one a level of nesting. An
operator on two operands matches the contexts that both have and keeps all; where a result must exist for pairs that
one operand says nothing about, that operand's rows get a copy for each of the pairs.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import algebra as A
from ..store import number, stage
from .semijoin import BROADCAST_ROWS, bounded, contexts, semijoin, unwatched

#: Most pairs of an outer set that is run pair by pair from the driver.
DRIVER_PAIRS = 64
SAFETY_STEPS = 1000


def value_columns(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c != "k" and not A.CONTEXT.fullmatch(c)]


class Lowering:
    """Lowers plans over a graph; equal nodes lower once, so Spark can reuse their exchanges.

    joins: every semijoin as the relational plan it replaces, an inner join with the unmerged right side and a
    distinct. watch sees the rows that semijoins test. keep: plans whose result is staged, for several consumers.
    """

    def __init__(self, graph, env: dict[str, DataFrame] | None = None, trace: A.Trace | None = None, joins: bool = False, watch: Callable = unwatched, keep: frozenset[int] = frozenset(), domains: dict[str, DataFrame] | None = None):
        self.graph, self.spark, self.env, self.done, self.trace = graph, graph.spark, dict(env or {}), {}, trace
        self.joins, self.watch, self.keep, self.domains = joins, watch, keep, dict(domains or {})

    def inner(self, env: dict[str, DataFrame] | None = None, domains: dict[str, DataFrame] | None = None) -> Lowering:
        return Lowering(self.graph, self.env if env is None else env, self.trace, self.joins, self.watch, self.keep, {**self.domains, **(domains or {})})

    def __call__(self, plan: A.Plan) -> DataFrame:
        # The same node under other bindings is another result.
        bound = [self.env[n] for n in sorted(A.free(plan)) if n in self.env]
        key = (id(plan), *map(id, bound))
        if key not in self.done:
            out = getattr(self, type(plan).__name__.lower())(plan)
            if self.trace is not None:
                out = stage(out, "trace")
                self.trace.rows.append((type(plan).__name__, out.count()))
            elif id(plan) in self.keep:
                out = stage(out, "shared")
            self.done[key] = (plan, bound, out)
        return self.done[key][2]

    def scan(self, p: A.Scan) -> DataFrame:
        return self.graph.link(p.name).select("k", "v")

    def rows(self, p: A.Rows) -> DataFrame:
        if isinstance(p.rows, DataFrame):
            return p.rows
        return self.spark.createDataFrame(list(dict.fromkeys(r if len(r) == 2 else (*r, None) for r in p.rows)), f"k {p.kind}, v {p.kind}")

    def var(self, p: A.Var) -> DataFrame:
        if p.name not in self.env:
            raise KeyError(f"nothing is bound to {p.name}")
        return self.env[p.name]

    def expanded(self, df: DataFrame, wanted: list[str]) -> DataFrame:
        """Rows repeated for every pair of the contexts that they lack."""
        for c in wanted:
            if c not in df.columns:
                pairs = self.domains[c]
                on = [x for x in contexts(pairs) if x in df.columns]
                new = [x for x in contexts(pairs) if x not in df.columns]
                names = df.columns
                df = (df.join(pairs, on) if on else df.crossJoin(bounded(pairs))).select(*new, *names)
        return df

    def select(self, p: A.Select) -> DataFrame:
        return self(p.child).where(p.pred)

    def semijoin(self, p: A.Semijoin) -> DataFrame:
        left, right = self(p.left), self(p.right)
        if self.joins and p.op in ("eq", "minus") and p.keep == "members" and not contexts(left) and not contexts(right):
            return self.joined(p, left, right)
        return semijoin(left, right, p.on, p.op, p.keep, p.strategy, p.residual, self.expanded, self.watch)

    def joined(self, p: A.Semijoin, left: DataFrame, right: DataFrame) -> DataFrame:
        """The join plan: all matches are made, then left rows are told apart."""
        names = [f"__m{i}" for i in range(len(p.compared))]
        theirs = [c for c in right.columns if p.residual]
        right = right.select(*(F.col(b).alias(m) for m, (_, b) in zip(names, p.compared, strict=True)), *(F.col(c).alias(f"r_{c}") for c in theirs), F.lit(True).alias("__hit"))
        test = reduce(lambda x, y: x & y, [F.col(a) == F.col(m) for m, (a, _) in zip(names, p.compared, strict=True)])
        test = test & F.expr(p.residual) if p.residual else test
        both = left.join(right, test, "inner" if p.op == "eq" else "left")
        if self.trace is not None:
            both = stage(both, "trace")
            self.trace.rows.append(("Join", both.count()))
        return (both if p.op == "eq" else both.where("__hit is null")).select(*left.columns).distinct()

    def equijoin(self, p: A.Equijoin) -> DataFrame:
        left, right = self(p.left), self(p.right)
        if p.how != "inner":
            left, right = self.expanded(left, contexts(right)), self.expanded(right, contexts(left))
        on = ["k", *(c for c in contexts(left) if c in right.columns)]
        lv, ctx = value_columns(left), list(dict.fromkeys([*contexts(left), *contexts(right)]))
        names = {c: "v" if i == 0 else f"v{i + 1}" for i, c in enumerate(lv)}
        theirs = {c: f"v{len(lv) + i + 1}" for i, c in enumerate(value_columns(right))}
        left = left.select(*contexts(left), "k", *(F.col(c).alias(n) for c, n in names.items()))
        right = right.select(*contexts(right), "k", *(F.col(c).alias(n) for c, n in theirs.items()))
        return left.join(right, on, p.how).select(*ctx, "k", *names.values(), *theirs.values())

    def group(self, p: A.Group) -> DataFrame:
        df = self(p.child)
        ctx, names = contexts(df), [n for n, _ in p.aggs]
        aggs = [F.expr(e).alias(n) for n, e in p.aggs]
        if len(p.by) == 1:
            return df.groupBy(*ctx, F.col(p.by[0]).alias("__by")).agg(*aggs).select(*ctx, F.col("__by").alias("k"), *names)
        out = df.groupBy(*ctx, *p.by).agg(*aggs)
        if not p.by:
            if ctx:  # a pair whose set is empty has a group too
                none = df.where("false").agg(*aggs)
                out = out.unionByName(self.absent(out, ctx).crossJoin(F.broadcast(none)))  # one row on the right
            return out.select(*ctx, F.lit(0).cast("long").alias("k"), *names)
        by = ["by_k" if c == "k" else c for c in p.by]
        out = out.withColumnRenamed("k", "by_k") if "k" in p.by else out
        if ctx:
            place = F.row_number().over(Window.partitionBy(*ctx).orderBy(*by)) - 1
            return out.withColumn("__k", place.cast("long")).select(*ctx, F.col("__k").alias("k"), *by, *names)
        return number(out, [F.col(c) for c in by], "__k").select(F.col("__k").alias("k"), *by, *names)

    def absent(self, df: DataFrame, ctx: list[str]) -> DataFrame:
        """Contexts, of the given columns, that df has no row of."""
        every = reduce(lambda a, b: a.join(b, [c for c in contexts(b) if c in a.columns]) if set(contexts(b)) & set(a.columns) else a.crossJoin(bounded(b)), [self.domains[c] for c in sorted(ctx, key=lambda c: -len(contexts(self.domains[c])))])
        return every.select(*ctx).distinct().join(df.select(*ctx).distinct(), ctx, "left_anti")

    def sort(self, p: A.Sort) -> DataFrame:
        return self(p.child).orderBy(*map(ordered, p.orders))

    def limit(self, p: A.Limit) -> DataFrame:
        """Ties of the order go by key and values, so the answer is one and the same."""
        child, orders = p.child, []
        if isinstance(child, A.Sort):
            orders, child = [ordered(o) for o in child.orders], child.child
        df = self(child)
        ctx = contexts(df)
        orders += [F.col(c) for c in df.columns if c not in ctx]
        if ctx:
            return df.withColumn("__r", F.row_number().over(Window.partitionBy(*ctx).orderBy(*orders))).where(F.col("__r") <= p.n).drop("__r")
        return df.orderBy(*orders).limit(p.n)

    def project(self, p: A.Project) -> DataFrame:
        df = self(p.child)
        ctx = contexts(df)
        names = ["v", *(f"v{i}" for i in range(2, len(p.exprs) + 1))]
        out = df.select(*ctx, F.expr(p.key).alias("k"), *(F.expr(e).alias(n) for n, e in zip(names, p.exprs, strict=False)))
        if p.on_conflict == "merge":
            kept = {p.key, *p.exprs} >= {"k", *value_columns(df)}  # then no two rows become one
            return out if kept else out.distinct()
        if p.on_conflict == "first":
            return out.groupBy(*ctx, "k").agg(F.min(F.struct(*names[: len(p.exprs)])).alias("f")).select(*ctx, "k", "f.*")
        counted = out.withColumn("__n", F.count(F.lit(1)).over(Window.partitionBy(*ctx, "k")))
        return counted.where(F.when(F.col("__n") > 1, F.raise_error(F.lit("project: a key repeats"))).otherwise(F.lit(True))).drop("__n")

    def setop(self, p: A.SetOp) -> DataFrame:
        left, right = self(p.left), self(p.right)
        if p.by == "key" and p.kind != "union":
            return semijoin(left, right, op="eq" if p.kind == "intersection" else "minus", expand=self.expanded)
        if set(contexts(left)) != set(contexts(right)):
            left, right = self.expanded(left, contexts(right)), self.expanded(right, contexts(left))
        right = right.select(*contexts(left), "k", *value_columns(right)).toDF(*contexts(left), "k", *value_columns(left))
        left = left.select(*right.columns)
        if p.kind == "union":
            return left.union(right).distinct()
        return left.intersect(right) if p.kind == "intersection" else left.subtract(right)

    def product(self, p: A.Product) -> DataFrame:
        left, right = self(p.left), self(p.right)
        ctx = list(dict.fromkeys([*contexts(left), *contexts(right)]))
        on = [c for c in contexts(left) if c in right.columns]
        named = lambda df, x: df.select(*contexts(df), *(F.col(c).alias(f"{x}{c}") for c in df.columns if c not in contexts(df)))
        left, right = stage(named(left, "l"), "product"), stage(named(right, "r"), "product")
        sides = left.count(), right.count()
        if not on and sides[0] * sides[1] > p.max_pairs:
            raise ValueError(f"a product of {sides[0] * sides[1]} pairs; the guard is {p.max_pairs}")
        small = F.broadcast if min(sides) <= min(BROADCAST_ROWS, 100_000) else (lambda df: df)
        one, two = (left, small(right)) if sides[1] <= sides[0] else (small(left), right)
        both = one.join(two, on) if on else one.crossJoin(two)
        names = [c for c in (*left.columns, *right.columns) if c not in ctx]
        if ctx:
            counted = both.groupBy(*on).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] if on else 0
            if (counted or 0) > p.max_pairs:
                raise ValueError(f"a product of {counted} pairs; the guard is {p.max_pairs}")
            return both.withColumn("__k", F.row_number().over(Window.partitionBy(*ctx).orderBy(*names)).cast("long")).select(*ctx, F.col("__k").alias("k"), *names)
        return number(both, [F.col(c) for c in names], "n").select((F.col("n") + 1).alias("k"), *names)

    def let(self, p: A.Let) -> DataFrame:
        kept = dict(self.env)
        for name, plan in p.bindings:
            self.env[name] = self(plan)
        out = self(p.body)
        self.env = kept
        return out

    def foreach(self, p: A.ForEach) -> DataFrame:
        outer = self(p.rows).where("k is not null")
        if p.strategy == "driver":
            out = self.one_by_one(p, outer)
        elif p.strategy == "lateral":
            out = self.lateral(p, outer)
        elif p.strategy == "udf":
            if contexts(outer):
                raise ValueError("a Python body runs at the outermost level only")
            out = shaped(outer.groupBy("k").applyInPandas(lambda pdf: p.body(pdf).assign(__key=pdf["k"].iloc[0]), f"{p.returns}, __key {outer.schema['k'].dataType.simpleString()}"), F.col("__key"))
        else:
            above = contexts(outer)
            mine = f"ctx{len(self.domains) + 1}" if self.domains else "ctx"
            lifted = outer.withColumn(mine, F.col("k")).select(*above, mine, *(c for c in outer.columns if c not in above))
            below = self.inner(domains={mine: lifted.select(*above, mine).distinct()})
            # A body that ignores the pair gives the same rows for every pair.
            found = below.expanded(below(p.body(A.Rows(lifted))), [mine])
            out = shaped(found, F.col(mine), [c for c in contexts(found) if c != mine])
        if p.outer:
            ctx = [c for c in contexts(outer) if c in out.columns]
            missing = outer.select(*ctx, "k").distinct().join(out.select(*ctx, "k").distinct(), [*ctx, "k"], "left_anti")
            out = out.unionByName(missing, allowMissingColumns=True)
        return out

    def one_by_one(self, p: A.ForEach, outer: DataFrame) -> DataFrame:
        if contexts(outer):
            raise ValueError("pairs are run one by one at the outermost level only")
        keys = outer.select("k").distinct().limit(DRIVER_PAIRS + 1).collect()
        if len(keys) > DRIVER_PAIRS:
            raise ValueError("too many pairs to run one by one from the driver")
        if not keys:
            return self.foreach(A.ForEach(A.Rows(outer), p.body))

        def one(row) -> DataFrame:
            return shaped(self.inner()(p.body(A.Rows(outer.where(F.col("k") == F.lit(row.k))))), F.lit(row.k))

        with ThreadPoolExecutor(4) as pool:
            return reduce(lambda a, b: a.unionByName(b), pool.map(one, keys))

    def lateral(self, p: A.ForEach, outer: DataFrame) -> DataFrame:
        """A correlated subquery a key, which Spark's optimizer takes apart again."""
        if contexts(outer):
            raise ValueError("a lateral join stands at the outermost level only")
        hole = A.Var("the pair of a lateral join")
        chain, at = [], p.body(hole)
        while not isinstance(at, A.Semijoin):
            if not isinstance(at, (A.Select, A.Project, A.Group, A.Sort, A.Limit)):
                raise ValueError(f"a lateral body is steps over one semijoin, not {type(at).__name__}")
            chain.append(at)
            at = at.child
        if at.right is not hole or at.op != "eq" or len(at.compared) > 1 or at.compared[0][1] != "k" or A.free(at.left):
            raise ValueError("a lateral body begins with a semijoin of a persistent set with the key of the pair")
        body = f"select * from {{links}} where {at.compared[0][0]} = __pair"
        for step in reversed(chain):
            if isinstance(step, A.Select):
                body = f"select * from ({body}) where {step.pred}"
            elif isinstance(step, A.Project):
                if step.on_conflict != "merge":
                    raise ValueError("a lateral body merges keys that meet")
                body = f"select distinct {', '.join([f'{step.key} as k', *(f'{e} as {n}' for e, n in zip(step.exprs, step.values, strict=True))])} from ({body})"
            elif isinstance(step, A.Group):
                if len(step.by) > 1:
                    raise ValueError("a lateral body groups by one column or none")
                aggs = ", ".join([f"{step.by[0] if step.by else '0L'} as k", *(f"{e} as {n}" for n, e in step.aggs)])
                body = f"select {aggs} from ({body})" + (f" group by {step.by[0]}" if step.by else "")
            elif isinstance(step, A.Limit):
                orders = step.child.orders if isinstance(step.child, A.Sort) else ()
                body = f"select * from ({body}) order by {', '.join([*orders, 'k', *step.values])} limit {step.n}"
        keys = outer.select(F.col("k").alias("__pair")).distinct()
        found = self.spark.sql(f"select * from {{keys}}, lateral ({body})", keys=keys, links=self(at.left))
        return shaped(found, F.col("__pair"), also=("__pair",))

    def iterate(self, p: A.Iterate) -> DataFrame:
        """Rounds until the condition is empty; in per-pair evaluation each pair stops by itself."""
        env = dict(self.env)
        for name, plan in p.init:
            env[name] = stage(self.inner(self.env)(plan), "init")
        result, finished = p.result or p.step[-1][0], []
        limit = p.max_steps or (1 if p.until is None else SAFETY_STEPS)
        own = {n for n, _ in (*p.init, *p.step)}
        for _ in range(limit):
            for name, plan in p.step:
                env[name] = stage(self.inner(env)(plan), "step")
            if p.until is None:
                continue
            still = self.inner(env)(p.until)
            ctx = contexts(still)
            if not ctx:
                if still.isEmpty():
                    break
                continue
            still = stage(still.select(*ctx).distinct(), "open")
            env[result] = self.expanded(env[result], ctx)
            finished.append(stage(env[result].join(still, ctx, "left_anti"), "finished"))
            for n in own:
                if n in env and set(ctx) <= set(contexts(env[n])):
                    env[n] = stage(env[n].join(still, ctx, "left_semi"), "step")
            if still.isEmpty():
                break
        else:
            if p.until is not None and not p.max_steps:
                raise RuntimeError(f"the stop condition isn't met after {limit} steps")
        return reduce(lambda a, b: a.unionByName(b), finished, env[result])


def shaped(df: DataFrame, key, above: list[str] = (), also: tuple = ()) -> DataFrame:
    """(outer contexts, key of the pair, key of the result, its values)."""
    values = [c for c in value_columns(df) if c not in ("__key", *also)]
    return df.select(*above, key.alias("k"), F.col("k").alias("v"), *(F.col(c).alias(f"v{i + 2}") for i, c in enumerate(values)))


def ordered(text: str):
    name, _, way = text.partition(" ")
    return F.col(name).desc() if way == "desc" else F.col(name)


def run_all(graph, plans: dict[str, A.Plan]) -> dict[str, DataFrame]:
    """Independent plans at once, each staged; the pool of threads feeds Spark's scheduler."""
    with ThreadPoolExecutor(max(1, len(plans))) as pool:
        return dict(zip(plans, pool.map(lambda p: stage(Lowering(graph)(p), "plan"), plans.values()), strict=True))
