import datetime as dt

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from bicount.functions import local, udfs
from bicount.operators import exact, graph
from bicount.sources import tables as T
from bicount.streaming import edges as E

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = [
    "graph_user_prop_profile", "graph_page_link_edges", "exact_butterflies_priority_purchase", "exact_bitriangles_algebraic_user_prop", "draws_degree_pair_user_prop_r",
    "est_degree_triple_bt_user_prop_l", "est_uniform_pair_bf_purchase_l", "variance_pairs_user_prop_l", "cluster_bfcc_nationkey", "join_as_of_previous", "join_interval_coactive",
    "window_daily_frames", "agg_rollup_region", "set_symmetric_difference", "function_sql_local", "function_table_wedges", "stream_dedupe", "stream_degrees", "source_edgelist_round_trip", "sort_global_ranks",
]


def plain(v):
    return round(v, 6) if isinstance(v, float) else int(v) if isinstance(v, bool) is False and isinstance(v, int) else str(v)[:19]


@pytest.mark.parametrize("name", CHECKED)
def test_query_matches_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted(repr([plain(r[c]) for c in cols]) for r in df.collect())
    rel = con.sql(entry.oracle_sql()[name])
    at = sorted(range(len(rel.columns)), key=lambda i: rel.columns[i])
    assert cols == [rel.columns[i] for i in at]
    assert got == sorted(repr([plain(x[i]) for i in at]) for x in rel.fetchall())


def test_entry(spark):
    r = entry.entry(spark).first()
    assert r.exact == 273554 and r.relative_error < 0.2


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_scan_is_pruned(spark, sf):
    plan = T.supply(spark, sf, F.col("l_returnflag") == "R").edges._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_returnflag), EqualTo(l_returnflag,R)" in plan
    assert "l_extendedprice" not in plan.split("ReadSchema")[1]


def test_bucketed_store_needs_no_shuffle(spark, sf):
    T.write_store(T.supply(spark, sf), "supply_store", 4)
    e = spark.table("supply_store_l")
    joined = e.alias("a").join(e.alias("b").hint("merge"), "l")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()


def test_udfs_agree(spark, sf):
    udfs.register(spark)
    g = T.user_prop(spark, sf)
    n = graph.adjacency(g)
    p = n.select(F.col("nbrs").alias("nu")).limit(20).crossJoin(n.select(F.col("nbrs").alias("nv")).limit(20))
    assert udfs.overlaps_with(p).where("built_in <> vectorised").count() == 0
    by = graph.BipartiteGraph(g.edges.select((F.col("l") % 3).cast("string").alias("g"), "l", "r"), ("g",))
    dense = {r.g: (r.bf, r.p3) for r in udfs.cluster_counts(by, "g").collect()}
    assert dense == {r.g: (int(r.f_butterfly), int(r.f_path3)) for r in exact.graphlets(by).collect()}
    assert spark.sql("SELECT * FROM draw_pairs(1, 50, 10)").where("u = v").count() == 0
    assert spark.sql("SELECT bitri_local(3, 2, 2, 2) x, bfly_local(3) y, three_path_local(4, 3) z, four_path_local(2, 3, 3) w").first() == (2, 3, 6, 6)


def test_streams(spark, tmp_path):
    day = dt.datetime(2024, 1, 1)
    rows = [(i, day + dt.timedelta(minutes=10 * i), 1 + i % 3, "click", 1.0, '{"k": %d}' % (i % 2)) for i in range(60)]
    for part in range(3):
        spark.createDataFrame(rows[part::3], E.EVENTS).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    src = lambda: E.stream_edges(spark, str(tmp_path / "in"))
    batch = E.as_edges(spark.createDataFrame(rows, E.EVENTS))
    E.start(E.dedupe_edges(E.with_lateness(src(), "2 days")).select("l", "r"), str(tmp_path / "c1"), path=str(tmp_path / "o1")).awaitTermination()
    assert {tuple(r) for r in spark.read.parquet(str(tmp_path / "o1")).collect()} == {tuple(r) for r in batch.select("l", "r").distinct().collect()}
    E.start(E.stream_degrees(src()), str(tmp_path / "c2"), name="deg", mode="complete").awaitTermination()
    assert {r.l: r.d for r in spark.table("deg").collect()} == {1: 20, 2: 20, 3: 20}
    E.start(E.stream_reservoir(src(), 2), str(tmp_path / "c3"), name="res", mode="update").awaitTermination()
    assert spark.table("res").count() > 0
    assert E.reservoir(batch, 3).count() == 3
    counts = E.window_counts(E.windowed_edges(batch))
    assert counts.agg(F.sum("bf")).first()[0] == 3 and counts.count() == 1
    assert E.coactive(batch, batch).count() > 0


def test_local_binomials(spark):
    r = spark.range(1).select(local.binom2(F.lit(5)), local.binom3(F.lit(5))).first()
    assert (r[0], int(r[1])) == (10, 10)
