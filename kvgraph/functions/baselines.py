"""What the semijoin programs are compared with; all give the same results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra import Plan
from ..plans.lower import Lowering
from ..store import stage, unstage


def navigate(graph, start: int, etype: str, k: int, most: int = 200) -> set[int]:
    """Node-by-node calls from a host program: one lookup job for every node visited. Tiny frontiers only."""
    at = {start}
    for _ in range(k):
        if len(at) > most:
            raise ValueError(f"{len(at)} lookups, one job each; the guard is {most}")
        links = graph.link(f"out.{etype}")
        at = {r.v for n in sorted(at) for r in links.where(F.col("k") == n).select("v").collect()}
    return at


def pipeline(graph, start: int, etype: str, k: int) -> DataFrame:
    """Piped rows, duplicates kept: one row a walk, distinct at the end."""
    e = graph.link(f"out.{etype}").select("k", "v")
    at = e.where(F.col("k") == start).select(F.col("v").alias("at"))
    for _ in range(k - 1):
        at = at.join(e, F.col("at") == F.col("k")).select(F.col("v").alias("at"))
    return at


def supersteps_bfs(graph, start: int, etype: str, max_steps: int = 100, max_depth: int | None = None) -> DataFrame:
    """Vertex-centric: in every superstep all active nodes send along all edges and combine what arrives.

    max_depth: the search asked for ends there, whether nodes are active or not; past max_steps it raises.
    """
    e = stage(graph.link(f"out.{etype}").select("k", "v"), "edges")
    ids = e.select("k").union(e.select("v")).distinct()
    state = stage(ids.select("k", F.when(F.col("k") == start, F.lit(0)).alias("depth"), (F.col("k") == start).alias("active")), "state")
    for step in range(1, max_steps + 1):
        sent = e.join(state.where("active"), "k").select(F.col("v").alias("k"), (F.col("depth") + 1).alias("got")).groupBy("k").agg(F.min("got").alias("got"))
        old = state
        state = stage(state.join(sent, "k", "left").select("k", F.coalesce("depth", "got").alias("depth"), (F.col("depth").isNull() & F.col("got").isNotNull()).alias("active")), "state")
        unstage(old)
        if step == max_depth or state.where("active").isEmpty():
            break
    else:
        raise RuntimeError(f"nodes are still active after {max_steps} supersteps")
    return state.where("depth is not null").select("k", "depth")


def join_plan(graph, plan: Plan) -> DataFrame:
    """The relational plan in place of a semijoin program, over the same links: every semijoin is an inner join with
    the right side as it is, and a distinct; a difference is an outer join that keeps what found nothing."""
    return Lowering(graph, joins=True)(plan)


def recursive_sql(graph, start: int, etype: str, depth: int) -> DataFrame:
    """A recursive query: a row a walk, so it is bounded by depth and fit for acyclic or shallow walks only."""
    graph.link(f"out.{etype}").select("k", "v").createOrReplaceTempView("__edges")
    return graph.spark.sql(f"with recursive w(node, depth) as (select {start}L, 0 union all select e.v, w.depth + 1 from w join __edges e on e.k = w.node where w.depth < {depth}) select node, min(depth) as depth from w group by node")
