"""Further queries for the operators around the motif methods, each with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicount.functions import udfs
from bicount.operators import exact
from bicount.operators import graph as G
from bicount.operators import sampling as S
from bicount.plans import sqltext as Q
from bicount.sources import tables as T
from bicount.sources.scratch import scratch
from bicount.streaming import edges as E

_ORDERS = "orders JOIN customer ON o_custkey = c_custkey"
_EVENTS = "SELECT ts, user_id AS l, CAST(json_extract_string(props, '$.k') AS BIGINT) AS r FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL AND user_id IS NOT NULL"


def register(add: Callable, graph: Callable) -> None:
    pu, up = graph("purchase"), graph("user_prop")
    P, UP = Q.edges("purchase"), Q.edges("user_prop")

    add("sql_estimate", lambda s, d: _by_sql(s, d), Q.bt_baseline(UP, "degree_pair", 500, 3))
    add("filter_in_blank", lambda s, d: T.load(s, d, "documents", "doc_id", "lang", "text").where(F.col("lang").isin("de", "fr") & (F.trim("text") != "") & F.col("text").isNotNull()).select("doc_id"), "SELECT doc_id FROM documents WHERE lang IN ('de', 'fr') AND trim(text) <> '' AND text IS NOT NULL")
    add("project_struct", lambda s, d: G.degrees(pu(s, d)).select("id", F.struct("id", "d").alias("v")).select("id", F.col("v.d").alias("d"), F.col("v.id").alias("again")), f"{P} SELECT l AS id, count(*) AS d, l AS again FROM e GROUP BY l")
    add("join_range_bucketised", lambda s, d: _bucketised(pu(s, d)), f"{P} SELECT id, lo FROM (SELECT l AS id, count(*) AS d FROM e GROUP BY l) JOIN (SELECT range AS i, range * 7 AS lo, range * 7 + 7 AS hi FROM range(0, 100)) ON d >= lo AND d < hi")
    add("agg_grouping_sets", lambda s, d: _grouping_sets(s, d), f"SELECT c_mktsegment, o_orderstatus, count(*) AS n FROM {_ORDERS} GROUP BY GROUPING SETS ((c_mktsegment), (o_orderstatus), ())")
    add("agg_unpivot_sides", lambda s, d: G.profile(up(s, d)).unpivot([], ["n_l", "n_r", "max_l", "max_r"], "what", "value"), f"{UP}, p AS ({Q.PROFILE}) SELECT what, CAST(value AS BIGINT) AS value FROM (SELECT 'n_l' AS what, n_l AS value FROM p UNION ALL SELECT 'n_r', n_r FROM p UNION ALL SELECT 'max_l', max_l FROM p UNION ALL SELECT 'max_r', max_r FROM p)")
    add("agg_min_max_by", lambda s, d: G.degrees(up(s, d)).withColumn("k", F.col("d") * 1_000_000 - F.col("id")).agg(F.max_by("id", "k").alias("top"), F.min_by("id", "k").alias("low"), F.bool_or(F.col("d") > 5).alias("some"), F.bool_and(F.col("d") > 0).alias("every")), f"{UP}, d AS (SELECT l AS id, count(*) AS d FROM e GROUP BY l) SELECT arg_max(id, d*1000000-id) AS top, arg_min(id, d*1000000-id) AS low, bool_or(d > 5) AS some, bool_and(d > 0) AS every FROM d")
    add("window_shares", lambda s, d: _shares(s, d), f"{P}, d AS (SELECT l AS id, count(*) AS d FROM e GROUP BY l) SELECT id, printf('%.6e', percent_rank() OVER w) AS pr, printf('%.6e', cume_dist() OVER w) AS cd, CAST(sum(d) OVER (PARTITION BY c_nationkey ORDER BY d RANGE BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS BIGINT) AS near, last_value(id) OVER f AS last, nth_value(id, 2) OVER f AS second FROM d JOIN customer ON c_custkey = id WINDOW w AS (PARTITION BY c_nationkey ORDER BY d), f AS (PARTITION BY c_nationkey ORDER BY d, id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
    add("sort_range_partitions", lambda s, d: G.degrees(pu(s, d)).repartitionByRange("d", "id").sortWithinPartitions("d", "id").withColumn("part", F.spark_partition_id()).groupBy("part").agg(F.min(F.struct("d", "id")).alias("lo"), F.max(F.struct("d", "id")).alias("hi"), F.count("*").alias("n")).agg(F.sum("n").alias("n"), F.min("lo.d").alias("lo"), F.max("hi.d").alias("hi")), f"{P} SELECT CAST(count(*) AS BIGINT) AS n, min(d) AS lo, max(d) AS hi FROM (SELECT count(*) AS d FROM e GROUP BY l)")
    add("function_url_parts", lambda s, d: T.load(s, d, "pages", "page_id", "url").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"), F.sha2("url", 256).alias("digest")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, sha256(url) AS digest FROM pages")
    add("graph_page_host", lambda s, d: T.page_host(s, d).edges, f"SELECT DISTINCT page_id AS l, {Q._ID.format('h')} AS r FROM (SELECT page_id, regexp_extract(h, '^(?:https?:)?//([^/?#]+)', 1) AS h FROM (SELECT page_id, unnest(regexp_extract_all(html, '(?i)href\\s*=\\s*[\"'']([^\"'']*)[\"'']', 1)) AS h FROM pages)) WHERE h <> ''")
    add("function_arrays", lambda s, d: _arrays(up(s, d)), f"{UP}, n AS (SELECT l, list(r ORDER BY r) AS x FROM e GROUP BY l) SELECT l, CAST(list_sum(x) AS BIGINT) AS total, list_bool_or(list_transform(x, lambda i: i % 7 = 0)) AS sevens, CAST(list_sum(list_transform(x, lambda i: i * i)) AS BIGINT) AS squares, CAST(len(list_filter(x, lambda i: i > 50)) AS INT) AS high, CAST(len(x) + 1 AS INT) AS joined, CAST(len(list_filter(x, lambda i: i <> x[1])) AS INT) AS rest FROM n")
    add("function_json", lambda s, d: T.load(s, d, "events", "event_id", "props").select("event_id", F.from_json("props", "k long").alias("p")).select("event_id", F.col("p.k").alias("k"), F.to_json(F.struct(F.col("p.k").alias("k"))).alias("again")).where("k is not null"), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, '{\"k\":' || json_extract_string(props, '$.k') || '}' AS again FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL")
    add("function_median_udaf", lambda s, d: up(s, d).edges.groupBy("l").agg(udfs.median_udaf("r").alias("m")).select("l", F.col("m").cast("double").alias("m")), f"{UP} SELECT l, median(r) AS m FROM e GROUP BY l")
    add("store_bucketed", lambda s, d: _stored(s, up(s, d)), f"{UP} SELECT l, count(*) AS d FROM e GROUP BY l")
    add("sink_partitioned", lambda s, d: _partitioned(s, d), f"SELECT DISTINCT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, l, r FROM ({_EVENTS})")
    add("sink_report", lambda s, d: _report(s, d), f"{UP} {Q.BF}")
    add("sql_views", lambda s, d: _views(s, d), f"{UP} SELECT count(*) AS m FROM e")

    day = "CAST(CAST(ts AS DATE) AS VARCHAR)"
    add("stream_foreach_batch_counts", lambda s, d: _batch_counts(s, d), f"WITH e AS MATERIALIZED (SELECT DISTINCT {day} AS g, l, r FROM ({_EVENTS})), p AS (SELECT a.g, a.l, b.l, count(*) AS xi FROM e a JOIN e b ON a.g = b.g AND a.r = b.r AND a.l < b.l GROUP BY a.g, a.l, b.l), f AS (SELECT g, sum(xi*(xi-1)//2) AS n FROM p GROUP BY g) SELECT d.g AS day, CAST(COALESCE(n, 0) AS BIGINT) AS bf FROM (SELECT DISTINCT g FROM e) d LEFT JOIN f USING (g)")
    add("stream_stream_coactive", lambda s, d: _stream_join(s, d), f"WITH x AS ({_EVENTS}) SELECT CAST(count(*) AS BIGINT) AS n FROM x a JOIN x b ON a.r = b.r AND a.l < b.l AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts + INTERVAL 1 HOUR")


def _by_sql(s: SparkSession, d: str) -> DataFrame:
    """A sampler's result as a view in SQL, over a view of edges."""
    T.register_views(s, d, "user_prop")
    S.estimate_view(s, "bicount_estimate", "edges_user_prop", "degree_pair", 500, 3, "l")
    return s.sql("SELECT format_string('%.6e', estimate * 1.000000001D) AS estimate FROM bicount_estimate")


def _bucketised(g: G.BipartiteGraph) -> DataFrame:
    """Range join by cells: every interval is listed under the cells it touches, every degree looks in its own."""
    width = 16
    bands = g.edges.sparkSession.range(100).select((F.col("id") * 7).alias("lo"), (F.col("id") * 7 + 7).alias("hi"))
    cells = bands.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))))
    deg = G.degrees(g).withColumn("cell", F.floor(F.col("d") / width))
    return deg.join(cells, "cell").where("d >= lo and d < hi").select("id", "lo")


def _grouping_sets(s: SparkSession, d: str) -> DataFrame:
    o, c = T.load(s, d, "orders"), T.load(s, d, "customer")
    rows = o.join(c, o.o_custkey == c.c_custkey)
    keys = [F.col("c_mktsegment"), F.col("o_orderstatus")]
    return rows.groupingSets([[keys[0]], [keys[1]], []], *keys).agg(F.count("*").alias("n"))


def _shares(s: SparkSession, d: str) -> DataFrame:
    c = T.load(s, d, "customer", "c_custkey", "c_nationkey")
    deg = G.degrees(T.purchase(s, d)).join(c, F.col("id") == c.c_custkey)
    by = Window.partitionBy("c_nationkey").orderBy("d")
    whole = Window.partitionBy("c_nationkey").orderBy("d", "id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    text = lambda x: F.format_string("%.6e", x)
    return deg.select("id", text(F.percent_rank().over(by)).alias("pr"), text(F.cume_dist().over(by)).alias("cd"), F.sum("d").over(by.rangeBetween(-3, 3)).alias("near"), F.last_value("id").over(whole).alias("last"), F.nth_value("id", 2).over(whole).alias("second"))


def _arrays(g: G.BipartiteGraph) -> DataFrame:
    n = G.adjacency(g).select(F.col("id").alias("l"), F.col("nbrs").alias("x"))
    zero = F.lit(0).cast("long")
    return n.select(
        "l", F.aggregate("x", zero, lambda a, b: a + b).alias("total"), F.exists("x", lambda i: i % 7 == 0).alias("sevens"),
        F.aggregate(F.zip_with("x", "x", lambda a, b: a * b), zero, lambda a, b: a + b).alias("squares"), F.size(F.filter("x", lambda i: i > 50)).alias("high"),
        F.size(F.array_union("x", F.array(F.lit(-1).cast("long")))).alias("joined"), F.size(F.array_except("x", F.slice("x", 1, 1))).alias("rest"),
    )


def _stored(s: SparkSession, g: G.BipartiteGraph) -> DataFrame:
    """Degrees from the bucketed store, whose adjacency needs no shuffle."""
    name = f"bicount_store_{scratch(s, 'x')[-12:]}"
    T.write_store(g, name, 4)
    return s.table(f"{name}_l").groupBy("l").agg(F.count("*").alias("d"))


def _partitioned(s: SparkSession, d: str) -> DataFrame:
    path = scratch(s, "by-day")
    T.write_edges(T.user_prop(s, d, by_day=True), path)
    return s.read.parquet(path).select(F.col("day").cast("string").alias("day"), "l", "r")


def _report(s: SparkSession, d: str) -> DataFrame:
    path = scratch(s, "report")
    T.write_report({"butterflies": exact.butterflies(T.user_prop(s, d)).select(F.col("total").cast("long").alias("total"))}, path)
    return s.read.schema("name string, row string").json(path).select(F.from_json("row", "total long").alias("r")).select("r.total")


def _views(s: SparkSession, d: str) -> DataFrame:
    T.register_views(s, d, "user_prop")
    return s.sql("SELECT count(*) AS m FROM edges_user_prop")


def _source(s: SparkSession, d: str) -> DataFrame:
    return E.as_edges(s.readStream.schema(s.read.parquet(f"{d}/events.parquet").schema).parquet(f"{d}/events.parquet*"))


def _batch_counts(s: SparkSession, d: str) -> DataFrame:
    """Butterflies of every day of each batch, counted while the stream runs."""
    base = scratch(s, "stream")
    E.start(_source(s, d), f"{base}/c", each=lambda df, i: E.batch_counts(df).write.mode("append").parquet(f"{base}/out")).awaitTermination()
    return s.read.parquet(f"{base}/out")


def _stream_join(s: SparkSession, d: str) -> DataFrame:
    base = scratch(s, "stream")
    E.start(E.coactive(_source(s, d), _source(s, d), "1 hour"), f"{base}/c", path=f"{base}/out").awaitTermination()
    return s.read.parquet(f"{base}/out").agg(F.count("*").alias("n"))
