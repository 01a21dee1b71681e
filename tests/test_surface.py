import duckdb
import pytest

import __spark_entry__ as entry_file
from graftwood.operators.forests import msf_edge_list
from graftwood.sources import files, tables

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUICK = [
    "op_canonical_edges", "op_both_directions", "op_induced_subgraph", "join_as_of", "join_range_band", "join_interval", "join_salted_hot", "agg_cube", "agg_pivot",
    "agg_adjacency_build", "win_shrink", "win_prefix_sum", "set_except_all", "fn_date", "fn_decimal_key", "fn_l2", "udf_sql_mix", "udaf_forest_weight", "udtf_msf",
    "source_graphgen", "stream_forest", "stream_sessions", "step_compact_sort", "step_connect_jump", "cost_table", "components",
]


def plain(v):
    return f"{float(v):.9g}" if isinstance(v, float) or type(v).__name__ == "Decimal" else str(v)


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, sf, duck, name):
    df = entry_file.queries()[name](spark, sf)
    want = duck.sql(entry_file.oracle_sql()[name])
    columns = sorted(df.columns)
    assert columns == sorted(want.columns)
    got = sorted(tuple(map(plain, r)) for r in df.select(*columns).collect())
    assert got == sorted(tuple(map(plain, r)) for r in duck.sql(f"select {', '.join(columns)} from ({entry_file.oracle_sql()[name]})").fetchall())


def test_entry(spark):
    assert entry_file.entry(spark).count() == 209


def test_files(spark, sf, tmp_path):
    g = tables.graph(spark, sf, "nation_region")
    rows = sorted(map(tuple, g.edges.select("u", "v", "w").collect()))
    for kind in ("parquet", "orc", "csv", "json"):
        g.edges.select("u", "v", "w").write.format(kind).save(f"{tmp_path}/{kind}")
        assert sorted(map(tuple, files.read_edges(spark, f"{tmp_path}/{kind}", kind).collect())) == rows
    files.write_dimacs(g.edges, f"{tmp_path}/dimacs")
    assert sorted(map(tuple, files.read_dimacs(spark, f"{tmp_path}/dimacs").collect())) == rows
    r = msf_edge_list(g)
    files.write_forest(r, f"{tmp_path}/forest", by_component=True)
    assert spark.read.parquet(f"{tmp_path}/forest").count() == 25
    assert files.resume(spark, f"{tmp_path}/none") is None
    files.checkpoint_round(g.edges, r.component, r.forest.select("eid"), f"{tmp_path}/rounds", 0)
    files.checkpoint_round(g.edges.limit(3), r.component, r.forest.select("eid"), f"{tmp_path}/rounds", 1)
    i, edges, component, eids = files.resume(spark, f"{tmp_path}/rounds")
    assert (i, edges.count(), component.count(), eids.count()) == (1, 3, 30, 25)


def test_keyed_stream(spark, tmp_path):
    from graftwood.session import scratch_path
    from graftwood.streaming import streams

    rows = [(1, 1, 2, 5), (1, 2, 3, 6), (1, 1, 3, 1), (2, 7, 8, 4)]
    for i, part in enumerate((rows[:2], rows[2:])):
        spark.createDataFrame(part, "user_id long, u long, v long, w long").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema("user_id long, u long, v long, w long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")  # typed state lives there
    try:
        streams.keyed_forest(stream).writeStream.outputMode("update").format("memory").queryName("keyed").option("checkpointLocation", scratch_path(spark, "s")).trigger(availableNow=True).start().awaitTermination(120)
    finally:
        spark.conf.set(provider, before)
    last = {r.user_id: (r.n_edges, r.weight) for r in spark.table("keyed").collect()}
    assert last == {1: (2, 6), 2: (1, 4)}


def test_driver_gives_memory_back(spark):
    from graftwood.session import relieve_driver, trim_native

    collectors = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    runs = lambda: sum(c.getCollectionCount() for c in collectors)
    before = runs()
    assert not relieve_driver(spark, 1 << 60)
    assert relieve_driver(spark, 0) and runs() > before
    assert trim_native(spark)


def test_streams_end_in_files(spark, sf, tmp_path):
    """Rows of a finished stream lie in files, not with the driver; a stream without rows has none."""
    from graftwood.queries import streams as queries

    for name in ("stream_dedupe", "stream_sessions"):
        df = entry_file.queries()[name](spark, sf)
        assert df.inputFiles() and df.count() > 0
    spark.createDataFrame([], "event_id long, ts timestamp").write.parquet(f"{tmp_path}/none")
    assert queries.finished(spark.readStream.schema("event_id long, ts timestamp").parquet(f"{tmp_path}/none"), "append").count() == 0


@pytest.mark.parametrize(("name", "table"), [("cost_table", "lineitem"), ("graph_six_vertices", "nation"), ("source_graphgen", "orders"), ("win_shrink", "orders")])
def test_rows_come_from_a_table(spark, sf, tmp_path, name, table):
    """With an empty table in its place nothing is left."""
    for t in TABLES:
        rows = spark.read.parquet(f"{sf}/{t}.parquet")
        (rows.limit(0) if t == table else rows.limit(1)).write.parquet(f"{tmp_path}/{t}.parquet")
    assert entry_file.queries()[name](spark, str(tmp_path)).count() == 0 < entry_file.queries()[name](spark, sf).count()


def test_plans(spark, sf):
    q = entry_file.queries()
    text = q["op_prune_pushdown"](spark, sf)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,45.0)]" in text
    assert "ReadSchema: struct<l_partkey:bigint,l_suppkey:bigint,l_quantity:double,l_extendedprice:double>" in text
    for name in ("op_canonical_edges", "agg_lightest_incident"):
        text = q[name](spark, sf)._jdf.queryExecution().toString()
        assert "SortAggregate" not in text and "CartesianProduct" not in text
