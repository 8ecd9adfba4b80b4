"""The property graph of the given tables, as links: labels, edge ends, attributes, neighbourhood indexes.

Object ids are type code << 48 | natural number + 1: positive, unique over nodes and edges, computed where
the row lies. Lines have no natural key and get consecutive numbers in a fixed order, as do turns beyond the
1024th of a conversation.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import build_adjacency, number, stage

NODES = {"region": ("region", "r_regionkey"), "nation": ("nation", "n_nationkey"), "customer": ("customer", "c_custkey"), "supplier": ("supplier", "s_suppkey"), "part": ("part", "p_partkey"), "order": ("orders", "o_orderkey"), "document": ("documents", "doc_id")}
EDGES = ("knows", "contains", "placed", "sold_in", "line_by", "line_of", "member_of", "supplies", "customer_in", "supplier_in", "nation_in", "act_click", "act_view", "act_purchase", "act_signup", "act_error", "reply_of")
CODES = {name: i + 1 for i, name in enumerate([*NODES, "line", "turn", "page", "event", *EDGES])}
MASK = (1 << 48) - 1


def oid(kind: str, n: Column) -> Column:
    return (F.lit(CODES[kind] << 48) + n.cast("long") + 1).cast("long")


def natural(c: str) -> Column:
    """The natural number of an object id."""
    return F.expr(f"({c} & {MASK}) - 1").cast("long")


def const(kind: str, n: int) -> int:
    return (CODES[kind] << 48) + n + 1


@dataclass(frozen=True)
class LinkName:
    """kind.direction.type[.attribute], e.g. tail.inv.contains, attr.fwd.customer.c_mktsegment, out.knows."""

    kind: str
    type: str
    direction: str = ""
    attribute: str = ""

    def __str__(self) -> str:
        return ".".join(x for x in (self.kind, self.direction, self.type, self.attribute) if x)


class TradeGraph:
    """Links by name, built lazily and once; derived edge types are staged in the shared folder."""

    made: dict = {}

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.dir, self.links, self.edge_sets = spark, sf_dir, {}, {}

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str) -> TradeGraph:
        key = (spark.sparkContext.applicationId, sf_dir)
        if key not in cls.made:
            cls.made[key] = cls(spark, sf_dir)
        return cls.made[key]

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.dir}/{name}.parquet")

    def lines(self) -> DataFrame:
        """n (consecutive), order, customer, part, supplier, quantity, price, shipdate, orderdate."""
        if "lines" not in self.edge_sets:
            li, o = self.table("lineitem"), self.table("orders")
            li = number(li.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice"), [F.col(c) for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")])
            joined = li.join(o.select("o_orderkey", "o_custkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
            cols = {"n": "n", "l_orderkey": "order", "o_custkey": "customer", "l_partkey": "part", "l_suppkey": "supplier", "l_quantity": "quantity", "l_extendedprice": "price", "l_shipdate": "shipdate", "o_orderdate": "orderdate"}
            self.edge_sets["lines"] = stage(joined.select(*(F.col(a).alias(b) for a, b in cols.items())), "lines")
        return self.edge_sets["lines"]

    def turns(self) -> DataFrame:
        """conv_id, turn, n (of the turn), before (of the turn before it), a row a turn after the first.

        Usual turns get conv_id * 1024 + turn where they lie; those it has no room for, consecutive numbers
        from 2^46 on, so that no two turns share one.
        """
        if "turns" not in self.edge_sets:
            t = self.table("conversations").where("conv_id is not null and turn > 0").select(F.col("conv_id").cast("long"), F.col("turn").cast("long")).distinct()
            ends = t.select("conv_id", F.explode(F.array("turn", F.col("turn") - 1)).alias("at")).distinct()
            fits = f"at between 0 and 1023 and conv_id between 0 and {(1 << 36) - 1}"
            far = number(ends.where(f"not ({fits})"), [F.col("conv_id"), F.col("at")]).select("conv_id", "at", (F.col("n") + (1 << 46)).alias("far"))
            far = stage(far, "far_turns")
            for name, off in (("n", 0), ("before", 1)):
                at = F.col("turn") - off
                t = t.withColumn("at", at).join(far, ["conv_id", "at"], "left").withColumn(name, F.coalesce("far", F.col("conv_id") * 1024 + F.col("at"))).drop("at", "far")
            self.edge_sets["turns"] = stage(t, "turns")
        return self.edge_sets["turns"]

    def edges(self, etype: str) -> DataFrame:
        """(edge, tail, head, and attributes) of an edge type."""
        if etype not in self.edge_sets:
            self.edge_sets[etype] = self._edges(etype)
        return self.edge_sets[etype]

    def _edges(self, etype: str) -> DataFrame:
        if etype not in EDGES:
            raise KeyError(f"no edge type {etype}")
        c, me = F.col, lambda n: oid(etype, n).alias("edge")
        ends = lambda a, x, b, y: (oid(a, c(x)).alias("tail"), oid(b, c(y)).alias("head"))
        if etype == "placed":
            return self.table("orders").select(me(c("o_orderkey")), *ends("customer", "o_custkey", "order", "o_orderkey"), c("o_orderdate").alias("date"))
        if etype == "customer_in":
            return self.table("customer").select(me(c("c_custkey")), *ends("customer", "c_custkey", "nation", "c_nationkey"))
        if etype == "supplier_in":
            return self.table("supplier").select(me(c("s_suppkey")), *ends("supplier", "s_suppkey", "nation", "s_nationkey"))
        if etype == "nation_in":
            return self.table("nation").select(me(c("n_nationkey")), *ends("nation", "n_nationkey", "region", "n_regionkey"))
        if etype.startswith("act_"):
            ev = self.table("events").where(c("event_type") == etype[4:]).withColumn("part", F.get_json_object("props", "$.k").cast("long"))
            return ev.where("part is not null and user_id is not null").select(me(c("event_id")), *ends("customer", "user_id", "part", "part"), "ts", "value")
        if etype == "reply_of":
            t = self.turns()
            return t.where("turn > 0").select(me(c("n")), oid("turn", c("n")).alias("tail"), oid("turn", c("before")).alias("head"))
        li = self.lines()
        if etype == "contains":
            return li.select(me(c("n")), *ends("order", "order", "part", "part"), "quantity", "price", "shipdate")
        if etype == "sold_in":
            return li.select(me(c("n")), *ends("supplier", "supplier", "line", "n"))
        if etype == "line_by":
            return li.select(me(c("n")), *ends("line", "n", "customer", "customer"))
        if etype == "line_of":
            return li.select(me(c("n")), *ends("line", "n", "part", "part"))
        if etype == "supplies":
            pairs, a, b = li.select(c("supplier").alias("a"), c("part").alias("b")).distinct(), "supplier", "part"
        elif etype == "member_of":
            pairs, a, b = li.groupBy(c("customer").alias("a"), c("supplier").alias("b")).agg(F.min("orderdate").alias("joined")), "customer", "supplier"
        else:  # knows: bought the same part, shipped in the same month
            bought = li.select("part", F.trunc("shipdate", "month").alias("month"), "customer").distinct()
            met = bought.alias("x").join(bought.alias("y"), ["part", "month"]).where("x.customer <> y.customer")
            pairs, a, b = met.groupBy(c("x.customer").alias("a"), c("y.customer").alias("b")).agg(F.min("month").alias("since")), "customer", "customer"
        numbered = number(pairs, [c("a"), c("b")])
        return stage(numbered.select(me(c("n")), *ends(a, "a", b, "b"), *(x for x in pairs.columns if x not in "ab")), etype)

    def link(self, name: str | LinkName) -> DataFrame:
        """A persistent pair set, flat: k, v (and mult for neighbourhood indexes)."""
        name = str(name)
        if name not in self.links:
            self.links[name] = self._link(name.split("."))
        return self.links[name]

    def _link(self, parts: list[str]) -> DataFrame:
        kind = parts[0]
        swap = lambda df: df.select(F.col("v").alias("k"), F.col("k").alias("v"))
        if kind == "label":
            sets = [self.table(t).select(oid(n, F.col(c)).alias("k"), F.lit(n).alias("v")) for n, (t, c) in NODES.items()]
            out = sets[0]
            for s in sets[1:]:
                out = out.union(s)
            return swap(out) if parts[1] == "inv" else out
        if kind in ("tail", "head"):
            out = self.edges(parts[2]).select(F.col("edge").alias("k"), F.col(kind).alias("v"))
            return swap(out) if parts[1] == "inv" else out
        if kind in ("out", "in"):
            return stage(build_adjacency(self.link(f"tail.fwd.{parts[1]}"), self.link(f"head.fwd.{parts[1]}"), kind).sort("k"), f"{kind}-{parts[1]}")
        if kind == "attr":
            _, way, otype, name = parts
            if otype == "page":
                # links_to: the paths are values, as they have no numbers
                one = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)) if name == "links_to" else F.col(name)
                out = self.table("pages").select(oid("page", F.col("page_id")).alias("k"), one.alias("v")).distinct()
            elif otype == "line":
                out = self.lines().select(oid("line", F.col("n")).alias("k"), F.col(name).alias("v"))
            elif otype in NODES:
                table, key = NODES[otype]
                out = self.table(table).select(oid(otype, F.col(key)).alias("k"), F.col(name).alias("v"))
            else:
                out = self.edges(otype).select(F.col("edge").alias("k"), F.col(name).alias("v"))
            out = out.where("v is not null")
            return swap(out) if way == "inv" else out
        raise KeyError(f"no link {'.'.join(parts)}")
