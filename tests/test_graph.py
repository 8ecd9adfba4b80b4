"""The algebra on hand-made graphs, every registered query against DuckDB, rewrites, census, streams."""

import os
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from kvgraph import algebra as A
from kvgraph import sources, store, streaming, tradegraph, workloads
from kvgraph.algebra import ForEach, Iterate, let, pairs, scan, var
from kvgraph.functions import baselines, graphops
from kvgraph.operators import udf
from kvgraph.plans import census, lower, rewrite, semijoin, text
from kvgraph.plans.lower import Lowering

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


class Toy:
    """A graph from edges {type: [(edge, tail, head)]} and attributes {name: {node: value}}."""

    def __init__(self, spark, edges, attrs=None):
        self.spark, self.edges_, self.attrs = spark, edges, attrs or {}

    def link(self, name):
        kind, *rest = name.split(".")
        if kind in ("tail", "head"):
            rows = [(e, (t, h)[kind == "head"]) for e, t, h in self.edges_[rest[1]]]
            rows = rows if rest[0] == "fwd" else [(v, k) for k, v in rows]
        elif kind in ("out", "in"):
            rows = sorted({(t, h) if kind == "out" else (h, t) for _, t, h in self.edges_[rest[0]]})
        elif kind == "label":
            rows = list(self.attrs["label"].items())
            rows = rows if rest[0] == "fwd" else [(v, k) for k, v in rows]
            return self.spark.createDataFrame(rows, "k long, v string" if rest[0] == "fwd" else "k string, v long")
        else:
            rows = list(self.attrs[rest[2]].items())
            return self.spark.createDataFrame(rows if rest[0] == "fwd" else [(v, k) for k, v in rows], "k long, v string" if rest[0] == "fwd" else "k string, v long")
        return self.spark.createDataFrame(rows, "k long, v long")


@pytest.fixture(scope="module")
def toy(spark):
    """Posts 3, 4, 5 tagged 6 and 7 by edges 8, 9, 11, 12."""
    return Toy(spark, {"tagged": [(8, 3, 6), (9, 4, 7), (11, 5, 6), (12, 5, 7)]}, {"label": {3: "post", 4: "post", 5: "post", 6: "tag", 7: "tag"}, "language": {3: "ca", 4: "en", 5: "ca"}})


@pytest.fixture(scope="module")
def g(spark):
    return tradegraph.TradeGraph.of(spark, SF)


def got(graph, plan):
    return sorted(tuple(r) for r in Lowering(graph)(plan).collect())


def test_toy_graph(toy):
    for index in (False, True):
        assert got(toy, graphops.neighbours(5, "tagged", index=index)) == [(5, 6), (5, 7)]
        assert got(toy, graphops.neighbours(6, "tagged", "in", index=index)) == [(6, 3), (6, 5)]
        assert got(toy, graphops.neighbours(graphops.nodes(4, 5), "tagged", index=index)) == [(4, 7), (5, 6), (5, 7)]
    assert got(toy, graphops.neighbours(5, "tagged", raw=True)) == [(11, 6), (12, 7)]
    assert got(toy, graphops.edges_into(graphops.nodes(6), "tagged")) == [(6, 8), (6, 11)]
    assert got(toy, graphops.degree(graphops.nodes(5), "tagged")) == [(5, 2)]
    assert got(toy, graphops.largest_hub("post", "tagged")) == [(5, 2)]
    assert got(toy, graphops.objects_with("post", "language", "k = 'ca'")) == [("ca", 3), ("ca", 5)]
    tagged = scan("in.tagged").select("k = 7")
    assert got(toy, graphops.objects_with("post", "language", "k = 'ca'").semijoin(tagged, ("v", "v"))) == [("ca", 5)]
    index = store.build_adjacency(toy.link("tail.fwd.tagged"), toy.link("head.fwd.tagged"))
    assert sorted(tuple(r) for r in index.collect()) == [(3, 6, 1), (4, 7, 1), (5, 6, 1), (5, 7, 1)]


def oracle(sql):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    r = con.execute(sql)
    return [c[0] for c in r.description], r.fetchall()


def plain(v):
    if isinstance(v, float):
        return f"{v:.9g}"
    return f"{float(v):.9g}" if type(v).__name__ == "Decimal" else str(v)


@pytest.mark.parametrize("name", sorted(workloads.queries()))
def test_query(spark, name):
    df = workloads.queries()[name](spark, SF)
    rows = df.collect()
    if name in workloads.oracle_sql():
        cols, want = oracle(workloads.oracle_sql()[name])
        assert sorted(cols) == sorted(df.columns)
        order = sorted(cols)
        assert sorted(tuple(plain(r[c]) for c in order) for r in rows) == sorted(tuple(plain(r[cols.index(c)]) for c in order) for r in want)


def test_golden_numbers(g, spark):
    assert [r["count"] for r in graphops.bfs(g, spark.createDataFrame([(0, workloads.START)], "ctx long, k long"), "knows").groupBy("depth").count().orderBy("depth").collect()] == [1, 18, 102, 29]
    assert g.link("out.knows").count() == 2108 and graphops.triangles(g, "knows").count() == 768
    assert [(r.k, r.v) for r in Lowering(g)(graphops.largest_hub("customer", "knows")).select(tradegraph.natural("k").alias("k"), "v").collect()] == [(70, 31)]
    assert Lowering(g)(workloads.w5_new_groups(limit=100)).agg(F.sum("v")).first()[0] == 54
    assert Lowering(g)(workloads.w5_new_groups(joint=False, limit=100)).agg(F.sum("v")).first()[0] == 964


@pytest.mark.parametrize("seed", range(3))
def test_strategies_and_laws(spark, seed):
    rng = random.Random(seed)
    rel = lambda n: spark.createDataFrame([(rng.randint(1, 60), rng.randint(1, 60)) for _ in range(n)] or [(1, 1)], "k long, v long").distinct()
    r, s = rel(80), rel(15)
    rows = lambda df: sorted(tuple(x) for x in df.collect())
    for on in (("k", "k"), ("k", "v"), ("v", "k"), ("v", "v")):
        right = {x[on[1]] for x in s.collect()}
        want = sorted(tuple(x) for x in r.collect() if x[on[0]] in right)
        for how in semijoin.STRATEGIES:
            assert rows(lower.semijoin(r, s, on, strategy=how)) == want, (on, how)
        rest = lower.semijoin(r, s, on, "minus")
        for how in ("bitmap", "bloom", "sort_merge", "index_temp"):
            assert rows(lower.semijoin(r, s, on, "minus", strategy=how)) == rows(rest), (on, how)
        assert rows(rest.union(lower.semijoin(r, s, on))) == rows(r)
        again = lower.semijoin(lower.semijoin(r, s, on), s, on)
        assert rows(again) == want
        for op, test in (("differs", lambda a, b: a != b), ("lt", lambda a, b: a < b), ("ge", lambda a, b: a >= b)):
            assert rows(lower.semijoin(r, s, on, op)) == sorted(tuple(x) for x in r.collect() if any(test(x[on[0]], b) for b in right))
        keys = {x.k for x in r.collect() if x[on[0]] in right}
        assert rows(lower.semijoin(r, s, on, keep="pairs")) == sorted(tuple(x) for x in r.collect() if x.k in keys)
    empty = s.limit(0)
    assert rows(lower.semijoin(r, empty)) == [] and rows(lower.semijoin(r, empty, op="minus")) == rows(r) and rows(lower.semijoin(r, empty, op="differs")) == []


def cyc(spark):
    return Toy(spark, {"e": [(100, 1, 2), (101, 2, 1), (102, 2, 3), (103, 3, 3), (104, 4, 5), (105, 4, 5)]})


def test_recursion(spark):
    toy = cyc(spark)
    src = spark.createDataFrame([(1, 1), (4, 4), (9, 9)], "ctx long, k long")
    assert sorted(tuple(r) for r in graphops.bfs(toy, src, "e").collect()) == [(1, 1, 0), (1, 2, 1), (1, 3, 2), (4, 4, 0), (4, 5, 1), (9, 9, 0)]
    assert sorted(r.k for r in graphops.bfs(toy, src.where("k = 1"), "e", 4, "cap_only", returns="frontier").collect()) == [1, 3]
    assert graphops.bfs(toy, src.limit(0), "e").count() == 0
    move = scan("out.e").semijoin(var("a"), ("k", "k")).project("v", "v")
    assert got(toy, Iterate((("a", graphops.nodes(1)),), (("a", move),), None, 3, "a")) == [(2, 2), (3, 3)]
    # assignments run in sequence: b sees the new a
    plan = Iterate((("a", graphops.nodes(1)), ("b", graphops.nodes(9))), (("a", move), ("b", var("a").union(var("b")))), None, 1, "b")
    assert got(toy, plan) == [(2, 2), (9, 9)]
    assert got(toy, Iterate((("a", graphops.nodes(7)),), (("a", move),), var("a"), 5, "a")) == []
    with pytest.raises(ValueError):
        Iterate((), (("a", move),), None, 0, "a")
    assert {r.k: r.label for r in graphops.components(toy, "e").collect()} == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4}


def test_foreach_strategies(spark):
    toy = cyc(spark)
    for body in (lambda x: scan("out.e").semijoin(x, ("k", "k")).group((), v="count(v)"), lambda x: scan("out.e").semijoin(x, ("k", "k")).project("v", "v").sort("k desc").limit(1)):
        lifted = got(toy, ForEach(graphops.nodes(1, 2, 4), body))
        assert lifted and lifted == got(toy, ForEach(graphops.nodes(1, 2, 4), body, "driver"))
    none = ForEach(graphops.nodes(9), lambda x: scan("out.e").semijoin(x, ("k", "k")).group(("k",), v="count(v)"), outer=True)
    assert got(toy, none) == [(9, None, None)]
    # the group of an empty set is one pair, lifted or not
    for how in ("lift", "driver", "lateral"):
        assert got(toy, ForEach(graphops.nodes(1, 9), lambda x: scan("out.e").semijoin(x, ("k", "k")).group((), v="count(v)"), how)) == [(1, 0, 1), (9, 0, 0)]
    with pytest.raises(ValueError, match="no strategy"):
        ForEach(graphops.nodes(1), lambda x: x, "anyhow")


def test_project_and_guards(spark):
    toy = cyc(spark)
    with pytest.raises(Exception, match="key repeats"):
        got(toy, scan("out.e").project("v", "k", on_conflict="error"))
    assert got(toy, scan("out.e").project("v", "k", on_conflict="first")) == [(1, 2), (2, 1), (3, 2), (5, 4)]
    with pytest.raises(ValueError, match="guard"):
        got(toy, scan("out.e").product(scan("out.e"), 3))
    assert got(toy, let(var("x").union(var("x")), x=scan("out.e").select("k = 1"))) == [(1, 2)]
    assert store.advise_indexes({"a": 100, "b": 5, "c": 0}, {"b": 4}) == ["a"]


def test_upkeep_of_parallel_edges(spark):
    index = store.build_adjacency(cyc(spark).link("tail.fwd.e"), cyc(spark).link("head.fwd.e"))
    one = spark.createDataFrame([(4, 5)], "k long, v long")
    after = store.apply_changes(index, one.limit(0), one)
    assert after.where("k = 4").first().mult == 1 and store.apply_changes(after, one.limit(0), one).where("k = 4").isEmpty()


def test_bitmaps_of_whole_link(g, spark):
    """Every collection comes back, also members at the ends of a bitmap."""
    assert workloads.queries()["layout_roundtrip_all"](spark, SF).select("k").distinct().count() == g.table("lineitem").select("l_suppkey").distinct().count()
    edge = sorted((k, v) for k in (1, 2) for v in (1, 8, 9, 32768, 32769, 65536, (7 << 48) + 5))
    back = store.from_chunked(store.to_chunked(spark.createDataFrame(edge, "k long, v long")))
    assert sorted(tuple(r) for r in back.collect()) == edge


def test_range_join_of_all_events_equals_brute_force(g, spark):
    ev = [(r.event_id, r.user_id, r.ts) for r in g.table("events").collect()]
    want = sorted((a, b) for a, u, t in ev for b, w, s in ev if u == w and a != b and abs((t - s).total_seconds()) <= 3600)
    found = sorted(tuple(r) for r in workloads.queries()["join_range_events"](spark, SF).collect())
    assert found == want and found


def test_turns_of_long_conversations_stay_apart(spark, tmp_path):
    """Conversations of more than 1024 turns share no number with those that follow."""
    lengths = {0: 1500, 1: 3, 2: 1025, 3: 2, 1 << 40: 4}
    rows = [(i, t) for i, n in lengths.items() for t in range(n)]
    spark.createDataFrame(rows, "conv_id long, turn long").write.parquet(f"{tmp_path}/conversations.parquet")
    made = tradegraph.TradeGraph(spark, str(tmp_path))
    edges = made.edges("reply_of").collect()
    assert len({r.edge for r in edges}) == len(edges) == sum(n - 1 for n in lengths.values())
    assert len({x for r in edges for x in (r.tail, r.head)}) == len(rows)
    above = {r.tail: r.head for r in edges}
    assert len(above) == len(edges) and sorted(_depth(above).values()) == sorted(n - 1 for n in lengths.values())


def _depth(above):
    """The number of replies below each root, along chains."""
    below, out = {h: t for t, h in above.items()}, {}
    for root in set(below) - set(above):
        n, at = 0, root
        while at in below:
            n, at = n + 1, below[at]
        out[root] = n
    return out


def test_recursion_beyond_its_safety_cap_raises(spark, monkeypatch):
    chain = Toy(spark, {"knows": [(100 + i, i, i + 1) for i in range(5)]})
    move = scan("out.knows").semijoin(var("at"), ("k", "k")).project("v", "v")
    plan = lambda steps: Iterate((("at", graphops.nodes(0)),), (("at", move),), var("at"), steps, "at")
    monkeypatch.setattr(lower, "SAFETY_STEPS", 3)
    with pytest.raises(RuntimeError, match="3 steps"):
        Lowering(chain)(plan(None))
    assert got(chain, plan(3)) == [(3, 3)]
    with pytest.raises(RuntimeError, match="3 supersteps"):
        baselines.supersteps_bfs(chain, 0, "knows", 3)
    assert baselines.supersteps_bfs(chain, 0, "knows", 6).count() == 6


def test_rewrites(g):
    start = graphops.nodes(workloads.START)
    plain_ = graphops.neighbours(start, "knows")
    fast = rewrite.use_index(plain_, {"knows"})
    assert census.operator_census(plain_)["semijoin"] == 3 and census.operator_census(fast) == {"semijoin": 1, "scan": 1} and got(g, fast) == got(g, plain_)
    j = scan("out.placed").equijoin(scan("attr.fwd.customer.c_name").select("v like '%1%'")).project("k", "v")
    s = rewrite.join_to_semijoin(j)
    assert census.operator_census(s)["equijoin"] == 0 and got(g, s) == got(g, j)
    c = scan("in.contains").semijoin(scan("out.placed"), ("v", "v")).semijoin(graphops.nodes(*range(5)), ("k", "k"))
    sizes = lambda p: 1 if isinstance(p, A.Rows) else 100
    o = rewrite.order_semijoins(c, sizes)
    assert isinstance(o.left.right, A.Rows) and got(g, o) == got(g, c)
    dup = scan("out.knows").select("k = 1").union(scan("out.knows").select("k = 1"))
    shared = rewrite.share(dup)
    assert shared.left is shared.right
    for w, f in workloads.WORKLOADS.items():
        p = f()
        assert rewrite.check(p, lambda n: True) == [], w
        assert got(g, rewrite.optimize(p, {"knows"})) == got(g, p), w
    assert rewrite.check(var("x").semijoin(scan("nope"), ("v9", "k")), lambda n: False) != []


def test_semijoin_never_a_nested_loop(g):
    for on in (("k", "k"), ("k", "v"), ("v", "k"), ("v", "v")):
        plan = lower.semijoin(g.link("out.supplies").select("k", "v"), g.link("out.supplies").select("k", "v"), on)
        text = plan._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in text and "Cartesian" not in text


def test_stored_links_meet_without_exchange(g, spark):
    stored = store.StoredGraph.save(g, ["out.placed", "out.act_view"], "alike", 4, store.fresh_path(spark, "alike"))
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = Lowering(stored)(scan("out.placed").semijoin(scan("out.act_view"), ("k", "k")))
        assert "Exchange" not in plan._jdf.queryExecution().executedPlan().toString()
        assert sorted(map(tuple, plan.select("k", "v").collect())) == got(g, scan("out.placed").semijoin(scan("out.act_view"), ("k", "k")))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    with pytest.raises(KeyError):
        stored.link("out.knows")


def test_census_shapes():
    h = scan("out.e").select("k = 1")
    p = scan("out.e").semijoin(h, ("k", "v")).semijoin(scan("x"), ("v", "k")).union(scan("out.e").semijoin(h, ("k", "k")))
    assert census.operator_census(p) == {"scan": 4, "select": 1, "semijoin": 3, "union": 1}
    assert census.semijoin_classes(p) == {"k-v": 1, "v-k": 1, "k-k": 1}
    assert census.program_lengths(p) == {2: 1, 1: 1} and census.program_lengths(p, "chains") == {2: 1, 1: 1}
    plans = [f() for f in workloads.WORKLOADS.values()]
    ops = [census.operator_census(p) for p in plans]
    # leads every operator but scan in four of the six; W1 and W2 have more projections and joins (see README)
    assert sum(o["semijoin"] == max(v for k, v in o.items() if k != "scan") for o in ops) == 4
    written, chosen = census.census_shares(plans), census.census_shares([rewrite.choose_link(p) for p in plans])
    assert 0.45 < written["scan_and_semijoin"] < 0.5 and 0.6 < written["key_on_the_left"] < 0.7
    assert chosen["key_on_the_left"] > 0.75  # links are read by their keys once the direction is chosen
    # printed totals of the published table and their own sum
    published = {"equijoin": 29, "foreach": 8, "group": 9, "limit": 5, "product": 9, "project": 27, "scan": 63, "select": 17, "semijoin": 79, "sort": 5, "union": 7}
    assert sum(published.values()) == 258 and round(100 * 79 / 258, 1) == 30.6 and round(100 * 70 / 249, 1) == 28.1


def test_baselines_agree(g):
    plan = graphops.two_hop(workloads.START, "knows", exclude=())
    ends = {r[0] for r in got(g, plan)}
    walks = baselines.pipeline(g, workloads.START, "knows", 2)
    assert ends == baselines.navigate(g, workloads.START, "knows", 2) == {r["at"] for r in walks.collect()}
    assert walks.count() == 303 and len(ends) == 117


def test_sources(spark, tmp_path, g):
    nation = sources.scan_table(spark, SF, "nation", ["n_nationkey", "n_name"], "n_regionkey = 1")
    for fmt in ("csv", "json", "orc"):
        (nation.write.option("header", True) if fmt == "csv" else nation.write).format(fmt).save(f"{tmp_path}/{fmt}")
        assert sorted(sources.read_any(spark, f"{tmp_path}/{fmt}", fmt, nation.schema.simpleString()[7:-1].replace(":", " ")).collect()) == sorted(nation.collect())
    sources.export_edges(g.link("out.placed"), f"{tmp_path}/edges")
    assert len(os.listdir(f"{tmp_path}/edges")) > 1
    sources.register_views(g, ["out.placed"])
    assert spark.sql("select count(*) from link_out_placed").first()[0] == 1500


def test_udfs(spark, toy):
    import pandas as pd

    def twice(s: pd.Series) -> pd.Series:
        return s * 2

    udf.register(spark, "twice", twice, "long")
    assert got(toy, scan("out.tagged").project("k", "twice(v)").select("k = 3")) == [(3, 12)]


def test_streams(spark, tmp_path):
    ev = spark.read.parquet(f"{SF}/events.parquet")
    ev.write.parquet(f"{tmp_path}/in")

    def drain(df, mode="append"):
        name = f"s{random.randint(0, 10**9)}"
        query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.table(name), query

    edges = lambda: streaming.edge_stream(spark, f"{tmp_path}/in")
    days, query = drain(streaming.windowed_degree(edges()), "complete")
    assert days.agg(F.sum("n")).first()[0] == 1000 and streaming.late_report(query) == 0
    slid, _ = drain(streaming.windowed_degree(edges(), "2 days", "1 day"), "complete")
    assert slid.agg(F.sum("n")).first()[0] == 2000
    closed, _ = drain(streaming.session_activity(edges()))
    assert 0 < closed.count() < 1000
    assert drain(streaming.dedup_edges(edges()))[0].count() == 1000
    some = spark.createDataFrame([(i,) for i in range(20)], "k long")
    assert drain(streaming.stream_semijoin_static(edges(), some))[0].count() == ev.where("user_id < 20").count()
    view, buy = edges().where("event_type = 'view'"), edges().where("event_type = 'purchase'")
    table = streaming.as_edges(ev)
    want = streaming.stream_semijoin_stream(table.where("event_type = 'view'"), table.where("event_type = 'purchase'"), "1 day", on=("k",))
    found = drain(streaming.stream_semijoin_stream(view, buy, "1 day", on=("k",)))[0]
    assert sorted(r.event_id for r in found.collect()) == sorted(r.event_id for r in want.collect()) != []
    ev.where("event_id % 10 = 0").write.parquet(f"{tmp_path}/gone")
    streaming.maintain_adjacency(edges(), f"{tmp_path}/adj", f"{tmp_path}/adjc", 8).awaitTermination()
    index = store.StoredIndex(spark, f"{tmp_path}/adj", 8)
    assert index.read(1).agg(F.sum("mult")).first()[0] == 1000
    streaming.running_hub(edges(), f"{tmp_path}/hub", f"{tmp_path}/hubc").awaitTermination()
    per = ev.groupBy("user_id").count()
    most = per.agg(F.max("count")).first()[0]
    assert sorted(map(tuple, spark.read.parquet(f"{tmp_path}/hub/version=1").select("k", "n").collect())) == sorted((r.user_id, most) for r in per.where(F.col("count") == most).collect())


def test_stream_of_edges_that_come_and_go(spark, tmp_path):
    """Batches one by one; the index after each is that of the edges that are left."""
    schema = "event_id long, ts timestamp, k long, v long, removed boolean"
    ts = __import__("datetime").datetime(2024, 1, 1)
    batches = [[(1, 2, False), (1, 2, False), (3, 4, False)], [(1, 2, True), (5, 6, False)], [(3, 4, True), (1, 2, True)]]
    want, held = [], {}
    for i, batch in enumerate(batches):
        spark.createDataFrame([(n, ts, k, v, gone) for n, (k, v, gone) in enumerate(batch)], schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        edges = spark.readStream.schema(schema).parquet(f"{tmp_path}/in")
        streaming.maintain_adjacency(edges, f"{tmp_path}/adj", f"{tmp_path}/adjc", 4).awaitTermination()
        for k, v, gone in batch:
            held[k, v] = held.get((k, v), 0) + (-1 if gone else 1)
        want = sorted((*p, n) for p, n in held.items() if n)
        index = store.StoredIndex(spark, f"{tmp_path}/adj", 4)
        assert sorted(map(tuple, index.read(i + 1).collect())) == want
    assert want == [(5, 6, 1)]


def test_upkeep_rewrites_touched_buckets_only(spark, tmp_path):
    whole = spark.range(2000).select((F.col("id") % 200).alias("k"), F.col("id").alias("v"))
    index = store.StoredIndex(spark, f"{tmp_path}/index", 16)
    index.create(whole.withColumn("mult", F.lit(1).cast("long")))
    new, old = spark.createDataFrame([(7, 9000), (7, 9000)], "k long, v long"), whole.where("k = 7 and v < 500")
    assert index.apply(new, old, 1) == 1
    rest = whole.where("not (k = 7 and v < 500)").withColumn("mult", F.lit(1).cast("long")).union(spark.createDataFrame([(7, 9000, 2)], "k long, v long, mult long"))
    assert sorted(map(tuple, index.read(1).collect())) == sorted(map(tuple, rest.collect()))
    assert index.read(0).count() == 2000 and len([v for v in index.manifest(1).values() if v == 1]) == 1
    assert index.apply(new, old.limit(0), 1) == 1 and index.read(1).where("v = 9000").first().mult == 2  # written again
    assert index.vacuum(1) == [] and sorted(index.manifest(1).values()).count(0) == 15


def test_shares_of_scans_and_ids():
    """Four scans that all feed semijoins, one through a select; one comparison of an attribute's value."""
    plan = scan("out.e").semijoin(scan("tail.inv.e").select("k = 1"), ("k", "v")).semijoin(scan("attr.inv.x.y").semijoin(scan("attr.inv.x.y"), ("k", "k")), ("v", "v"))
    shares = census.census_shares([plan])
    assert shares["scans_into_semijoins"] == 1.0 and shares["ids_compared"] == 2 / 3
    assert census.census_shares([scan("out.e").equijoin(scan("out.f"))])["scans_into_semijoins"] == 0.0


def test_semijoin_programs_make_fewer_rows_than_joins(g):
    """What the joins of a plan make, before rows are told apart, is never less than what its semijoins keep."""
    for w in ("w2", "w5", "w6"):
        plan = workloads.WORKLOADS[w]()
        semi, joins = census.trace_sizes(g, plan), census.trace_sizes(g, plan, True)
        kept = sum(n for op, n in semi if op == "Semijoin")
        made = sum(n for op, n in joins if op == "Join")
        assert semi[-1][1] == joins[-1][1] and made >= kept, (w, made, kept)


def test_strategies_are_what_they_say(g, spark):
    left, right = g.link("out.supplies").select("k", "v"), g.link("out.act_view").select("k", "v")
    executed = lambda how, op="eq": lower.semijoin(left, right, ("v", "v"), op, strategy=how)._jdf.queryExecution().executedPlan().toString()
    assert "getbit" in executed("bloom") and executed("bloom").count("xxhash64") >= 4 and "Subquery" in executed("bit_array")
    assert "&" in executed("bitmap") and "bit_or" in executed("bitmap") and "~" in executed("bitmap", "minus") and "LeftAnti" not in executed("bitmap", "minus")
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = executed("index_temp")
        assert "Bucketed: true" in plan and plan.count("Exchange hashpartitioning(v") == 0  # the left side isn't exchanged again
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    p = census.Probes()
    census.run(lower.semijoin(left, right, ("v", "v"), strategy="bloom", watch=p.watch))
    (first, before), (then, after) = p.counts()
    exact = lower.semijoin(left, right, ("v", "v")).count()
    assert (first, then) == ("filter", "tests") and before == left.count() and exact <= after <= exact + 0.1 * before


def test_patterns_by_hand(spark):
    """Posts 1, 2 by edges with a weight to tags 5, 6; authors 8, 9 of posts."""
    graph = Toy(spark, {"tag": [(100, 1, 5), (101, 1, 6), (102, 2, 6)], "by": [(200, 1, 8), (201, 2, 9)]})
    weight = spark.createDataFrame([(100, 1), (101, 7), (102, 9)], "k long, v long")
    link = graph.link
    graph.link = lambda name: weight if name == "attr.fwd.tag.weight" else link(name)
    heavy = ("tag", "out", None, ("weight", "v > 5"))
    posts = graphops.nodes(1, 2, 3)
    assert [r[0] for r in got(graph, graphops.match_path(None, posts, [heavy]))] == [6]
    assert got(graph, graphops.match_path(None, posts, [heavy], "ends")) == [(1, 6), (2, 6)]
    assert got(graph, graphops.match_path(None, graphops.nodes(8, 9), [("by", "in", None), heavy], "all")) == [(6, 8, 1), (6, 9, 2)]
    assert [r[0] for r in got(graph, graphops.match_star(posts, [[heavy], [("by", "out", "k = 9")]]))] == [2]
    assert [r[0] for r in got(graph, graphops.match_star(posts, [[("tag", "out", "k = 6")], [("by", "out", None)]]))] == [1, 2]


def test_exact_hops_and_degrees(spark):
    toy = cyc(spark)
    assert got(toy, graphops.k_hop(1, "e", 2, semantics="exact")) == [(3, 3)]
    assert got(toy, graphops.k_hop(1, "e", 1, semantics="exact")) == [(2, 2)]
    assert got(toy, graphops.degree(None, "e", "both")) == [(1, 1), (2, 2), (3, 2), (4, 1), (5, 1)]
    assert got(toy, graphops.degree(None, "e", "both", "edges")) == [(1, 2), (2, 3), (3, 2), (4, 2), (5, 2)]
    with pytest.raises(ValueError):
        graphops.degree(None, "e", "up")


def test_literal_stop_rule(spark):
    """On a cycle of two the frontier alternates: the literal rule never holds, and only a cap ends it."""
    toy = Toy(spark, {"e": [(100, 1, 2), (101, 2, 1)]})
    src = spark.createDataFrame([(0, 1)], "ctx long, k long")
    assert graphops.bfs(toy, src, "e").count() == 2
    assert [r.k for r in graphops.bfs(toy, src, "e", 3, "no_change", returns="frontier").collect()] == [2]
    with pytest.raises(RuntimeError, match="hasn't ended"):
        graphops.bfs(toy, src, "e", stop="no_change", most_steps=5)


def test_python_bodies_and_grouped_functions(spark, toy):
    udf.register_grouped(spark, "spread", lambda s: int(s.max() - s.min()), "long")
    assert got(toy, scan("out.tagged").group(("k",), v="spread(v)")) == [(3, 0), (4, 0), (5, 1)]
    each = udf.for_each_python(scan("out.tagged"), lambda pdf: pdf.nlargest(1, "v")[["k", "v"]], "k long, v long")
    assert got(toy, each) == [(3, 3, 6), (4, 4, 7), (5, 5, 7)]
    with pytest.raises(ValueError):
        ForEach(scan("out.tagged"), lambda x: x, "udf")


def test_stored_inverses_and_catalog(g, spark):
    stored = store.StoredGraph.save(g, ["head.fwd.placed"], "inverse", 4, store.fresh_path(spark, "inverse"))
    with pytest.raises(KeyError):
        stored.link("head.inv.placed")
    name = stored.build_inverted("head.fwd.placed", 4)
    assert name == "head.inv.placed" and sorted(map(tuple, stored.link(name).collect())) == sorted((v, k) for k, v in stored.link("head.fwd.placed").collect())
    stored.drop(name)
    with pytest.raises(KeyError):
        stored.drop(name)
    sizes = rewrite.estimate(store.Catalog(g, ["out.knows", "out.placed"]))
    assert sizes(scan("out.knows")) == 2108 and sizes(scan("out.knows").select("k = 1")) < 40 and sizes(scan("out.placed").limit(3)) == 3
    typed = store.TypedLinks.save(g, ["out.placed", "out.supplies"], store.fresh_path(spark, "typed"))
    plan = typed.link("out.placed")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(link" in plan and typed.link("out.placed").count() == 1500


def test_staged_folders_go(spark):
    df = store.stage(spark.range(5), "x")
    path = df.staged_at.removeprefix("file:").replace("//", "/", 1)
    assert os.path.exists(path)
    store.unstage(df)
    assert not os.path.exists(path)


def test_run_all_is_independent(g):
    plans = {w: workloads.WORKLOADS[w]() for w in ("w2", "w6")}
    out = lower.run_all(g, plans)
    for w, p in plans.items():
        assert sorted(map(tuple, out[w].collect())) == got(g, p)
    assert pairs((1, 2)).values == ("v",)


TEXTS = [
    ("scan tail.inv.tagged", scan("tail.inv.tagged")),
    ("scan tail.inv.tagged | where k = 5 and v in (11, 12)", scan("tail.inv.tagged").select("k = 5 and v in (11, 12)")),
    ("scan head.fwd.tagged | keep (scan tail.inv.tagged | where k = 5) on k = v", scan("head.fwd.tagged").semijoin(scan("tail.inv.tagged").select("k = 5"), ("k", "v"))),
    ("scan out.tagged | drop nodes 3 4", scan("out.tagged").minus(pairs((3, 3), (4, 4)))),
    ("scan out.tagged | keep nodes 4 5 on k >= v", scan("out.tagged").semijoin(pairs((4, 4), (5, 5)), ("k", "v"), "ge")),
    ("scan out.tagged | keep nodes 3 on k != k", scan("out.tagged").semijoin(pairs((3, 3)), ("k", "k"), "differs")),
    ("scan out.tagged | swap | group k : v = count(v), hi = max(v)", scan("out.tagged").swap().group(("k",), v="count(v)", hi="max(v)")),
    ("scan out.tagged | group : v = count(k)", scan("out.tagged").group((), v="count(k)")),
    ("scan out.tagged | project v : k, concat('a|b;', k)", scan("out.tagged").project("v", "k", "concat('a|b;', k)")),
    ("scan out.tagged | join scan label.fwd | sort v desc, k | limit 2", scan("out.tagged").equijoin(scan("label.fwd")).sort("v desc", "k").limit(2)),
    ("nodes 1 2 | union nodes 2 3", pairs((1, 1), (2, 2)).union(pairs((2, 2), (3, 3)))),
    ("nodes 1 2 | intersect nodes 2 3", pairs((1, 1), (2, 2)).intersection(pairs((2, 2), (3, 3)))),
    ("nodes 1 2 | except nodes 2 3", pairs((1, 1), (2, 2)).difference(pairs((2, 2), (3, 3)))),
    ("nodes 1 2 | product nodes 3", pairs((1, 1), (2, 2)).product(pairs((3, 3)))),
    ("a := nodes 5; b := scan out.tagged | keep a; b | project v : v", let(var("b").project("v", "v"), a=pairs((5, 5)), b=scan("out.tagged").semijoin(var("a")))),
]


@pytest.mark.parametrize("words, plan", TEXTS, ids=[w for w, _ in TEXTS])
def test_text_form_equals_builder(toy, words, plan):
    assert got(toy, text.parse(words)) == got(toy, plan) != []


@pytest.mark.parametrize("words", ["", "scan", "other", "scan a | fly", "scan a | where", "scan a | limit x", "scan a | project v", "scan a | group k", "scan a | drop scan b on k < k", "a = scan b; a", "scan (a", "scan a)", "scan a | where v = 'x", "b := a; a := scan x; b"])
def test_text_form_refuses(words):
    with pytest.raises(text.PlanError):
        text.parse(words)


def test_triangles_agree(toy, spark):
    """A clique of four with a tail, both directions of each edge; the subgraph without node 4 has one triangle."""
    clique = [(a, b) for a in range(1, 5) for b in range(1, 5) if a != b] + [(4, 5), (5, 4)]
    graph = Toy(spark, {"knows": [(100 + i, a, b) for i, (a, b) in enumerate(clique)]})
    assert graphops.triangles(graph, "knows").count() == 4
    assert sorted(map(tuple, graphops.triangles(graph, "knows", per="node").collect())) == [(n, 3) for n in range(1, 5)]
    assert {tuple(r) for r in graphops.triangles(graph, "knows", per="edge").collect()} == {(a, b, 2) for a, b in clique if a < b < 5}
    assert graphops.triangles(graph, "knows", pairs((1, 1), (2, 2), (3, 3)), "graph").first().n == 1


@pytest.mark.parametrize("stop", ["no_new", "no_change", "cap_only"])
def test_search_shares_rows_among_sources(spark, stop):
    """150 sources, the 64th bit and odd contexts among them, against a search of each by itself; a level has at most a
    row a node and 64 sources."""
    rng = random.Random(3)
    edges = sorted({(rng.randrange(40), rng.randrange(40)) for _ in range(70)})
    graph = Toy(spark, {"e": [(1000 + i, a, b) for i, (a, b) in enumerate(edges)]})
    sources = [(c if c else None, rng.randrange(40)) for c in range(-75, 75)] + [(7, 1), (7, 2)]
    want = set()
    for ctx in {c for c, _ in sources}:
        depth = {k: 0 for c, k in sources if c == ctx}
        for d in range(1, 5):
            depth |= {b: d for a, b in edges if a in depth and depth[a] == d - 1 and b not in depth}
        want |= {(ctx, k, d) for k, d in depth.items()}
    df = spark.createDataFrame(sources, "ctx long, k long")
    found = list(map(tuple, graphops.bfs(graph, df, "e", 4, stop).collect()))
    assert set(found) == want and len(found) == len(want)
    packed = graphops.bfs(graph, df, "e", 4, stop, returns="packed").collect()
    assert len({(r.word, r.k, r.depth) for r in packed}) == len(packed) and {r.word for r in packed} == {0, 1, 2}
    assert sum((r.bits & (1 << 64) - 1).bit_count() for r in packed) == len(want)


@pytest.mark.parametrize("name", ["bfs_no_change", "base_supersteps_bfs", "bfs_levels", "iterate_until"])
def test_walks_end_where_their_sql_ends(spark, monkeypatch, name):
    """A chain of twelve customers is deeper than the walks of the SQL."""
    ids = [tradegraph.const("customer", i) for i in range(12)]
    chain = Toy(spark, {"knows": [(i, a, b) for i, (a, b) in enumerate(zip(ids, ids[1:]))]})
    monkeypatch.setattr(tradegraph.TradeGraph, "of", lambda *_: chain)
    sql = workloads.oracle_sql()[name].replace(workloads.KNOWS, "knows as (select i as k, i + 1 as v from range(11) t(i))")
    found = workloads.queries()[name](spark, "").collect()
    assert sorted(map(tuple, found)) == sorted(duckdb.connect().execute(sql).fetchall()) and len(found) == 8


#: Counted by hand from the plans' source: workload, operators, semijoin classes.
BY_HAND = {
    "w1": ({"equijoin": 6, "limit": 1, "project": 9, "scan": 10, "select": 4, "semijoin": 6, "sort": 1, "union": 2}, {"k-v": 3, "v-v": 3}),
    "w2": ({"equijoin": 4, "limit": 2, "project": 4, "scan": 7, "select": 2, "semijoin": 2, "sort": 2}, {"k-k": 1, "v-k": 1}),
    "w3": ({"equijoin": 1, "group": 2, "limit": 1, "project": 5, "scan": 8, "select": 5, "semijoin": 7, "sort": 1, "union": 1}, {"k-k": 1, "k-v": 5, "v-k": 1}),
    "w4": ({"equijoin": 1, "group": 1, "limit": 1, "project": 2, "scan": 7, "select": 3, "semijoin": 6, "sort": 1}, {"k-k": 4, "v-k": 1, "v-v": 1}),
    "w5": ({"equijoin": 3, "group": 1, "limit": 1, "project": 6, "scan": 8, "select": 3, "semijoin": 6, "sort": 1, "union": 1}, {"k-k": 1, "k-v": 2, "v-k": 2, "v-v": 1}),
    "w6": ({"equijoin": 1, "group": 1, "limit": 1, "project": 4, "scan": 7, "select": 3, "semijoin": 6, "sort": 1, "union": 1}, {"k-k": 2, "k-v": 2, "v-v": 2}),
}


def test_census_by_hand():
    """Plans are counted here: they read no table, so no registered query counts them."""
    for w, (ops, classes) in BY_HAND.items():
        plan = workloads.WORKLOADS[w]()
        assert census.operator_census(plan) == ops and census.semijoin_classes(plan) == classes
    assert not {"census_classes", "census_lengths", "census_operators", "census_rewritten", "census_shares", "census_toy"} & set(workloads.queries())
