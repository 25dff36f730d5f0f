"""Schemas, readers, sinks, the data source, layouts, functions, streams, and the registered queries."""

import datetime as dt
import uuid

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

import recurra.queries as q
from recurra import oracles
from recurra.functions import keys, udfs
from recurra.operators.closure import closure
from recurra.sources.layout import LayoutPolicy, SegmentStore, co_partitioned, keyed_copy, materialise, two_way
from recurra.sources.readers import EdgeListSource, read_edges, write_edges
from recurra.sources.schema import EdgeSchema, ingest
from recurra.streaming import incremental as inc

EDGE = "src long, dst long"


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_ingest(spark):
    got = ingest(spark.createDataFrame([(1, 2), (1, 2), (None, 3), (4, None)], "a int, b int"), "a", "b")
    assert rows(got.edges) == [(1, 2)] and got.dropped() == 2 and got.edges.dtypes == [("src", "bigint"), ("dst", "bigint")]
    with pytest.raises(ValueError):
        EdgeSchema.validate(spark.createDataFrame([], T.StructType([T.StructField(c, T.MapType(T.StringType(), T.LongType())) for c in ("src", "dst")])))


@pytest.mark.parametrize("kind", ["parquet", "csv", "json", "orc"])
def test_files(spark, tmp_path, kind):
    edges = spark.createDataFrame([(1, 2), (2, 3)], EDGE)
    write_edges(edges, f"{tmp_path}/e", kind)
    assert rows(read_edges(spark, f"{tmp_path}/e", kind)) == [(1, 2), (2, 3)]


def test_malformed_rows_fail(spark, tmp_path):
    (tmp_path / "e.csv").write_text("src,dst\n1,x\n")
    with pytest.raises(Exception):
        read_edges(spark, str(tmp_path / "e.csv"), "csv").collect()


def test_data_source(spark):
    spark.dataSource.register(EdgeListSource)
    tree = spark.read.format("edge_list").option("fanout", 2).option("nodes", 31).option("parts", 3).load()
    assert rows(tree) == sorted(((k - 1) // 2, k) for k in range(1, 31))
    assert spark.read.format("edge_list").option("nodes", 0).load().count() == 0


def test_layouts(spark, tmp_path):
    edges = spark.createDataFrame([(k, k + 1) for k in range(20)], EDGE)
    kept = materialise(edges, LayoutPolicy(store="parquet", path=str(tmp_path)))
    assert kept.rows == 20 and rows(kept.df) == rows(edges)
    name = f"t_{uuid.uuid4().hex}"
    by_src, by_dst = two_way(edges, name, 4)
    joined = by_dst.alias("a").join(by_src.alias("b").hint("merge"), F.col("a.dst") == F.col("b.src"))
    plan = joined._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 0  # both sides lie as the join wants them
    with co_partitioned(spark):
        assert spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition") == "false"
    assert rows(keyed_copy(edges, "src", name + "_k", 2)) == rows(edges)
    store = SegmentStore(spark, f"{tmp_path}/store")
    assert store.manifest() == []
    store.append(edges, power=1)
    store.append(edges.where("src < 3"), power=2)
    again = SegmentStore(spark, f"{tmp_path}/store")
    assert [(e["round"], e["rows"], e["power"]) for e in again.manifest()] == [(0, 20, 1), (1, 3, 2)]
    assert again.read().count() == 23 and again.read([1]).count() == 3


def test_functions(spark):
    k = spark.range(0, 40).select(F.col("id"), keys.tree_parent(F.col("id"), 3).alias("p"), keys.tree_depth(F.col("id"), 3).alias("d")).collect()
    level = {0: 0}
    for r in k[1:]:
        assert r.p == (r.id - 1) // 3
        level[r.id] = level[r.p] + 1
    assert all(r.d == level[r.id] for r in k) and k[0].p is None
    a = spark.createDataFrame([(1, 2), (3, 4)], EDGE)
    assert keys.fingerprint(a).collect() == keys.fingerprint(a.orderBy(F.desc("src"))).collect()
    big, small = spark.createDataFrame([(1, i) for i in range(50)] + [(2, 0)], "k long, v long"), spark.createDataFrame([(1, 10), (2, 20)], "k long, w long")
    assert rows(keys.salted_join(big, small, "k", 4).select("k", "v", "w")) == rows(big.join(small, "k"))
    path = spark.range(1).select(keys.step_path(F.array(F.lit(1), F.lit(2)), F.lit(3)).alias("a"), keys.step_path(F.array(F.lit(1)), F.lit(1)).alias("b")).first()
    assert path.a == [1, 2, 3] and path.b is None


def test_udfs(spark):
    udfs.register(spark)
    assert rows(spark.sql("SELECT * FROM tree_edges(2, 2)")) == [(0, 1), (0, 2), (1, 3), (1, 4), (2, 5), (2, 6)]
    assert rows(spark.sql("SELECT * FROM radix_schedule(9, 3)")) == [(0, 1, 1), (0, 1, 2), (1, 3, 3), (1, 3, 6), (2, 9, 9)]
    assert spark.sql("SELECT tree_parent(5L, 2L) AS p").first().p == 2
    assert rows(udfs.local_closure(spark.createDataFrame([("g", 1, 2), ("g", 2, 1), ("h", 5, 6)], "g string, src long, dst long"), "g")) == [("g", 1, 1), ("g", 1, 2), ("g", 2, 1), ("g", 2, 2), ("h", 5, 6)]
    flat = udfs.reach_gini(spark.createDataFrame([(1, 2), (3, 4)], EDGE)).first().gini
    assert abs(flat) < 1e-9


def test_incremental_closure(spark):
    batches = [[(1, 2), (2, 3)], [(4, 1), (3, 4)], [], [(10, 1), (3, 11), (1, 2)], [(11, 10)]]
    follow, seen = inc.IncrementalClosure(), []
    for b in batches:
        follow.add(spark.createDataFrame(b, EDGE))
        seen += b
        assert rows(follow.df()) == rows(closure(spark.createDataFrame(seen, EDGE)).df)


def test_streams(spark, tmp_path):
    t = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    events = [(1, t(1), 10), (1, t(2), 11), (2, t(2), 20), (1, t(3), 12)]
    spark.createDataFrame(events, "user_id long, ts timestamp, event_id long").coalesce(1).write.parquet(f"{tmp_path}/ev")
    stream = spark.readStream.schema("user_id long, ts timestamp, event_id long").parquet(f"{tmp_path}/ev")

    def drain(df, mode="append"):
        name = f"m_{uuid.uuid4().hex}"
        query = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
        query.processAllAvailable()
        query.stop()
        return rows(spark.table(name))

    assert drain(inc.chain_edges(stream)) == [(10, 11)]  # the watermark has not passed the last event
    assert rows(inc.drained(inc.chain_edges(stream, "0 seconds"))) == [(10, 11), (11, 12)]
    edges = stream.select("ts", F.col("user_id").alias("src"), F.col("event_id").alias("dst"))
    assert drain(inc.edge_counts(edges), "complete")[1][2] == 2
    assert sum(r[2] for r in drain(inc.edge_counts(edges, "sliding", "1 hour", "30 minutes"), "complete")) == 8
    assert len(drain(inc.edge_counts(edges, "session", "90 minutes"), "append")) in (0, 1, 2)
    assert len(drain(inc.distinct_edges(edges))) == 4
    closed = spark.createDataFrame([(10, 11), (10, 12)], EDGE)
    assert drain(inc.reached_events(stream, closed)) == [(10, 11), (10, 12)]
    follow = inc.IncrementalClosure()
    run = edges.select("src", "dst").writeStream.foreachBatch(follow.on_batch).start()
    run.processAllAvailable()
    run.stop()
    assert len(rows(follow.df())) == 4
    good, late = inc.split_late(spark.createDataFrame(events, "user_id long, ts timestamp, event_id long"), int(t(2).replace(tzinfo=dt.UTC).timestamp() * 1000))
    assert (good.count(), late) == (3, 1)


def test_chains_across_batches(spark, tmp_path):
    """Events that come late, but within the watermark, take their place in the chain."""
    import os

    t = lambda h, m=0: dt.datetime(2024, 1, 1, h, m)
    kind = "user_id long, ts timestamp, event_id long"
    batches = [[(1, t(0), 10), (1, t(0, 20), 12), (2, t(0, 5), 20)], [(1, t(0, 10), 11), (1, t(0, 30), 13)], [(3, t(9), 30)], [(1, t(9), 14), (2, t(9, 1), 21)], [(3, t(20), 31)]]
    os.makedirs(f"{tmp_path}/in")
    for k, batch in enumerate(batches):
        spark.createDataFrame(batch, kind).coalesce(1).write.parquet(f"{tmp_path}/w{k}")
        (one,) = [f for f in os.listdir(f"{tmp_path}/w{k}") if f.endswith(".parquet")]
        os.rename(f"{tmp_path}/w{k}/{one}", f"{tmp_path}/in/{k}.parquet")
        os.utime(f"{tmp_path}/in/{k}.parquet", (1_700_000_000 + 10 * k,) * 2)
    stream = spark.readStream.schema(kind).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    assert rows(inc.drained(inc.chain_edges(stream, "1 hour"))) == [(10, 11), (11, 12), (12, 13), (13, 14), (20, 21)]


def test_no_local_checkpoint_folder_on_a_cluster():
    from types import SimpleNamespace

    from recurra.sources.layout import scratch

    context = SimpleNamespace(getCheckpointDir=lambda: None, master="spark://host:7077")
    with pytest.raises(ValueError):
        scratch(SimpleNamespace(sparkContext=context, conf=SimpleNamespace(get=lambda *_: None)))


def test_registry():
    names, sql = q.queries(), oracles.oracle_sql()
    assert set(sql) <= set(names) and len(names) > 90
    assert set(names) - set(sql) == {"observed_io", "observed_cpu"}


@pytest.mark.parametrize("name", ["smart_tree2", "minimal_part_hop", "hops_nation_trade", "swap_part_hop_smart", "rule_same_generation", "cost_ratio_tree2"])
def test_queries_match_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("part", "customer", "orders", "lineitem", "supplier", "nation", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('/root/testdata/sf0.001/{t}.parquet')")
    df = q.queries()[name](spark, "/root/testdata/sf0.001")
    res = con.execute(oracles.oracle_sql()[name])
    order = [[d[0] for d in res.description].index(c) for c in df.columns]
    assert sorted(map(tuple, df.collect()), key=str) == sorted((tuple(r[k] for k in order) for r in res.fetchall()), key=str)


def test_the_package_is_shipped(spark):
    from recurra.shipping import ship

    ship(spark)
    ship(spark)
    assert spark.sparkContext._recurra_shipped


def test_paths(spark):
    from recurra.operators.select import extensible, paths

    e = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (2, 4), (5, 5)], EDGE)
    assert sorted(r.path for r in paths(e, [1]).collect()) == [[1, 2], [1, 2, 3], [1, 2, 4]]
    assert paths(e, [5]).collect() == [] and len(paths(e, [1], most=1).collect()) == 1
    assert rows(extensible(e)) == [(1, 2), (2, 3), (3, 1), (5, 5)]


def test_deterministic_counters(spark):
    got = {r.method: r for r in q.observed_rounds_by_method(spark, "/root/testdata/sf0.001").collect()}
    assert len({r.tuples for r in got.values()}) == 1
    assert got["semi_naive"].products > got["minimal"].products
    seen = {(r.family, r.depth, r.method): r for r in q.observed_io(spark, "/root/testdata/sf0.01").collect()}
    # Counted from what rounds did, so near the model without being it; step by step costs most on lists.
    assert all(r.observed > 0 and abs(r.deviation) < 1.5 for r in seen.values()) and any(r.deviation for r in seen.values())
    assert seen["list", 24, "smart"].observed_ratio > 1.5 and seen["list", 24, "minimal"].observed_ratio > 1.5


def test_trees_of_whole_tables(spark):
    sf = "/root/testdata/sf0.01"
    keys = spark.read.parquet(f"{sf}/customer.parquet").where("c_custkey >= 1").count()
    assert keys > 1093
    for name in ("tree2_customer_all", "tree3_customer_all"):
        assert q.EDGES[name](spark, sf).count() == keys
    assert q.flagship(spark, sf).select("dst").distinct().count() == keys
    prefix = {n for n, _, edges, _ in q.CLOSURES if edges in ("tree2_customer", "tree3_customer")}
    assert {f"{n}_all" for n in prefix} <= set(q.queries()) & set(oracles.oracle_sql())


def test_small_reach_is_counted_exactly(spark, tmp_path):
    # Keys of which two pairs share a register of 4096, each: 9 descendants would be taken for 7.
    keys = [97174, 121357, 9214, 29223, 39944, 72709, 89160, 89260, 94791, 101668]
    rows = [(k, 1, i) for i, k in enumerate(keys)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, day int").selectExpr("o_orderkey", "o_custkey", "timestamp_seconds(86400 * day) AS o_orderdate").write.parquet(f"{tmp_path}/orders.parquet")
    assert [tuple(r) for r in q.approx_reach(spark, str(tmp_path)).collect()] == [(True, len(keys) - 1)]


@pytest.mark.parametrize("name", [
    "cost_break_even",
    "cost_buffer_sweep",
    "cost_multiplications",
    "cost_overcompute",
    "cost_radix_io",
    "cost_radix_table",
    "cost_ratio_drops",
    "cost_ratio_lists",
    "cost_ratio_tree2",
    "cost_ratio_tree3",
    "cost_ratio_methods",
    "cost_seminaive_io",
])
def test_costs_come_from_the_keys_that_are_there(spark, tmp_path, name):
    import duckdb

    # A tree of 2500 keys, one repeated: no depth of it is that of a larger table, and its last levels are not full.
    spark.range(2500).union(spark.range(7, 8)).selectExpr("id AS o_orderkey").write.parquet(f"{tmp_path}/orders.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM read_parquet('{tmp_path}/orders.parquet/*.parquet')")
    df = q.queries()[name](spark, str(tmp_path))
    res = con.execute(oracles.oracle_sql()[name])
    order = [[d[0] for d in res.description].index(c) for c in df.columns]
    got = df.collect()
    plain = lambda r: tuple(round(x, 3) if isinstance(x, float) else x for x in r)
    assert got and sorted(map(plain, got), key=str) == sorted((plain([r[k] for k in order]) for r in res.fetchall()), key=str)
    assert str(oracles.oracle_sql()[name]).count("FROM orders")
