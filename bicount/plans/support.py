"""Queries for the operators around the motif methods: joins, windows, sets, functions, streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bicount.functions import local, udfs
from bicount.operators import exact
from bicount.operators import graph as G
from bicount.plans import sqltext as Q
from bicount.sources import tables as T
from bicount.sources.scratch import scratch
from bicount.streaming import edges as E

P, SU, UP, PL = Q.edges("purchase"), Q.edges("supply"), Q.edges("user_prop"), Q.edges("page_link")


def _round_trip(spark: SparkSession, d: str, fmt: str) -> DataFrame:
    g = T.supply(spark, d)
    path = scratch(spark, "edges")
    T.write_edges(g, path, fmt)
    return T.read_edges(spark, path, fmt).edges


def _streamed(spark: SparkSession, d: str, build: Callable[[DataFrame], DataFrame], mode: str = "append") -> DataFrame:
    """Run a stream over the events file to its end and return what it wrote."""
    base = scratch(spark, "stream")
    E.start(build(E.as_edges(spark.readStream.schema(spark.read.parquet(f"{d}/events.parquet").schema).parquet(f"{d}/events.parquet*"))), f"{base}/c", each=lambda df, i: df.write.mode("append").parquet(f"{base}/out"), mode=mode).awaitTermination()
    return spark.read.parquet(f"{base}/out")


def register(add: Callable, graph: Callable) -> None:
    g = {n: graph(n) for n in T.GRAPHS}
    pu, su, up, pl = g["purchase"], g["supply"], g["user_prop"], g["page_link"]
    w_pairs = lambda gr: G.pair_overlaps(gr)

    # sources and filters
    for fmt in ("parquet", "orc", "csv", "json", "edgelist"):
        add(f"source_{fmt}_round_trip", lambda s, d, fmt=fmt: _round_trip(s, d, fmt), f"{SU} SELECT l, r FROM e")
    year = lambda: (F.col("o_orderdate") >= "1997-01-01") & (F.col("o_orderdate") < "1998-01-01")
    y97 = lambda s, d, y=1997: T.purchase(s, d, F.year("o_orderdate") == y)
    ysql = lambda y: f"SELECT DISTINCT o_custkey AS l, l_partkey AS r FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE year(o_orderdate) = {y}"
    add("filter_date_range", lambda s, d: T.purchase(s, d, year()).edges, f"SELECT DISTINCT o_custkey AS l, l_partkey AS r FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1998-01-01'")
    add("filter_return_flag", lambda s, d: T.supply(s, d, F.col("l_returnflag") == "R").edges, "SELECT DISTINCT l_suppkey AS l, l_partkey AS r FROM lineitem WHERE l_returnflag = 'R'")
    add("filter_degree", lambda s, d: G.degree_filter(g["doc_token"](s, d), "r", 2, 100).edges.agg(F.count("*").alias("m")), f"{Q.edges('doc_token')} SELECT count(*) AS m FROM e JOIN (SELECT r FROM e GROUP BY r HAVING count(*) BETWEEN 2 AND 100) USING (r)")
    add("filter_quality_docs", lambda s, d: G.induced(g["doc_token"](s, d), left=T.load(s, d, "labels").where("quality = 1").select(F.col("doc_id").alias("l"))).edges.agg(F.count("*").alias("m")), f"{Q.edges('doc_token')} SELECT count(*) AS m FROM e WHERE l IN (SELECT doc_id FROM labels WHERE quality = 1)")
    add("filter_url_like", lambda s, d: T.load(s, d, "pages", "page_id", "url").where(F.col("url").rlike("^https") & ~F.col("url").like("%ref=%") & F.col("url").isNotNull()).select("page_id"), "SELECT page_id FROM pages WHERE regexp_matches(url, '^https') AND url NOT LIKE '%ref=%' AND url IS NOT NULL")

    # joins
    add("join_sort_merge_wedges", lambda s, d: _wedges_per_centre(pu(s, d), "merge"), f"{P} SELECT a.r AS x, count(*) AS n FROM e a JOIN e b ON a.r = b.r AND a.l < b.l GROUP BY a.r")
    add("join_shuffle_hash_wedges", lambda s, d: _wedges_per_centre(pu(s, d), "shuffle_hash"), f"{P} SELECT a.r AS x, count(*) AS n FROM e a JOIN e b ON a.r = b.r AND a.l < b.l GROUP BY a.r")
    add("join_broadcast_nation", lambda s, d: _edges_by_nation(s, d), f"{P} SELECT n_name, count(*) AS m FROM e JOIN customer ON l = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
    add("join_self_pairs", lambda s, d: w_pairs(su(s, d)), f"{SU} {Q.PAIRS}")
    add("join_semi_segment", lambda s, d: G.induced(pu(s, d), left=T.load(s, d, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("l"))).edges, f"{P} SELECT l, r FROM e WHERE l IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')")
    add("join_anti_never_bought", lambda s, d: T.load(s, d, "part", "p_partkey").join(pu(s, d).edges, F.col("p_partkey") == F.col("r"), "left_anti"), f"{P} SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT r FROM e)")
    add("join_left_outer_degrees", lambda s, d: T.load(s, d, "customer", "c_custkey").join(G.degrees(pu(s, d)), F.col("c_custkey") == F.col("id"), "left").select("c_custkey", F.coalesce("d", F.lit(0)).alias("d")), f"{P} SELECT c_custkey, COALESCE(d, 0) AS d FROM customer LEFT JOIN (SELECT l, count(*) AS d FROM e GROUP BY l) ON l = c_custkey")
    add("join_full_outer_years", lambda s, d: _deg(y97(s, d), "a").join(_deg(y97(s, d, 1998), "b"), "id", "full").select("id", F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b")), f"SELECT COALESCE(x.l, y.l) AS id, COALESCE(a, 0) AS a, COALESCE(b, 0) AS b FROM (SELECT l, count(*) AS a FROM ({ysql(1997)}) GROUP BY l) x FULL JOIN (SELECT l, count(*) AS b FROM ({ysql(1998)}) GROUP BY l) y ON x.l = y.l")
    add("join_range_intervals", lambda s, d: _degree_bands(pu(s, d)), f"{P} SELECT band, count(*) AS n FROM (SELECT count(*) AS d FROM e GROUP BY l) JOIN (VALUES (0, 0, 20), (1, 20, 40), (2, 40, 60), (3, 60, 1000000)) b(band, lo, hi) ON d >= lo AND d < hi GROUP BY band")
    add("join_as_of_previous", lambda s, d: _as_of(s, d), "SELECT a.event_id, max(b.ts) AS last_seen FROM events a LEFT JOIN (SELECT e.* FROM events e JOIN (SELECT user_id, min(event_type) AS t FROM events GROUP BY user_id) f ON e.user_id = f.user_id AND e.event_type = f.t) b ON a.user_id = b.user_id AND (b.ts < a.ts OR (b.ts = a.ts AND b.event_id < a.event_id)) GROUP BY a.event_id")
    add("join_interval_coactive", lambda s, d: _coactive(s, d), "SELECT a.user_id AS u, b.user_id AS v, count(*) AS n FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id < b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts + INTERVAL 1 HOUR GROUP BY a.user_id, b.user_id")
    add("join_multiway_triangles", lambda s, d: exact.triangles(up(s, d).flip()).agg(F.count("*").alias("n"), F.sum(F.col("a") + F.col("b") + F.col("c")).alias("overlaps")), f"{Q.edges('user_prop', 'r')}, p AS MATERIALIZED ({Q.PAIRS}) SELECT count(*) AS n, CAST(sum(x.xi + y.xi + z.xi) AS BIGINT) AS overlaps FROM p x JOIN p y ON x.v = y.u JOIN p z ON z.u = x.u AND z.v = y.v")

    # aggregates, windows, sorting, sets
    add("agg_adjacency", lambda s, d: G.adjacency(up(s, d)).select("id", "d", F.concat_ws(",", F.transform("nbrs", lambda x: x.cast("string"))).alias("nbrs")), f"{UP} SELECT l AS id, count(*) AS d, string_agg(CAST(r AS VARCHAR), ',' ORDER BY r) AS nbrs FROM e GROUP BY l")
    add("agg_distinct_sides", lambda s, d: g["doc_token"](s, d).edges.agg(F.countDistinct("l").alias("n_l"), F.countDistinct("r").alias("n_r")), f"{Q.edges('doc_token')} SELECT count(DISTINCT l) AS n_l, count(DISTINCT r) AS n_r FROM e")
    add("agg_sketch_sides", lambda s, d: g["doc_token"](s, d).edges.agg(F.hll_sketch_estimate(F.hll_sketch_agg("r")).alias("hll"), F.approx_count_distinct("r").alias("approx")))
    add("agg_percentiles", lambda s, d: G.degrees(pu(s, d)).agg(F.median("d").alias("median"), F.percentile("d", 0.9).alias("p90"), F.round(F.stddev("d"), 6).alias("sd")), f"{P} SELECT median(d) AS median, quantile_cont(d, 0.9) AS p90, round(stddev(d), 6) AS sd FROM (SELECT CAST(count(*) AS DOUBLE) AS d FROM e GROUP BY l)")
    add("agg_max_by_partner", lambda s, d: w_pairs(su(s, d)).groupBy("u").agg(F.max(F.struct("xi", (-F.col("v")).alias("n"))).alias("b")).select("u", (-F.col("b.n")).alias("v"), F.col("b.xi").alias("xi")), f"{SU} SELECT u, arg_max(v, (xi, -v)) AS v, max(xi) AS xi FROM ({Q.PAIRS}) GROUP BY u")
    add("agg_rollup_region", lambda s, d: _by_place(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("m")), f"{P} SELECT r_name, n_name, count(*) AS m FROM e JOIN customer ON l = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
    add("agg_cube_segment_status", lambda s, d: _orders(s, d).cube("c_mktsegment", "o_orderstatus").agg(F.count("*").alias("n")), "SELECT c_mktsegment, o_orderstatus, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY CUBE (c_mktsegment, o_orderstatus)")
    add("agg_pivot_status", lambda s, d: _orders(s, d).groupBy("c_mktsegment").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT c_mktsegment, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
    add("agg_having_overlap", lambda s, d: w_pairs(pu(s, d)).where("xi >= 6"), f"{P} SELECT u, v, xi FROM ({Q.PAIRS}) WHERE xi >= 6")
    add("agg_correlation", lambda s, d: exact.butterflies_per_vertex(pu(s, d)).join(G.degrees(pu(s, d)), "id").agg(F.round(F.corr("d", "bf"), 6).alias("corr")), f"{P}, bf AS ({Q.BF_VERTEX}) SELECT round(corr(d, bf), 6) AS corr FROM bf JOIN (SELECT l, count(*) AS d FROM e GROUP BY l) ON l = id")
    add("window_rank_nation", lambda s, d: _nation_ranks(s, d), f"{P}, bf AS ({Q.BF_VERTEX}) SELECT id, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER v AS INT) AS rk, CAST(dense_rank() OVER v AS INT) AS dr, CAST(ntile(4) OVER w AS INT) AS q FROM bf JOIN customer ON c_custkey = id WINDOW w AS (PARTITION BY c_nationkey ORDER BY bf DESC, id), v AS (PARTITION BY c_nationkey ORDER BY bf DESC)")
    add("window_daily_frames", lambda s, d: _daily_frames(s, d), "WITH x AS (SELECT strftime(ts, '%Y-%m-%d') AS day, count(DISTINCT (user_id, json_extract_string(props, '$.k'))) AS n FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL AND user_id IS NOT NULL GROUP BY 1) SELECT day, n, CAST(sum(n) OVER (ORDER BY day ROWS 2 PRECEDING) AS BIGINT) AS n3, lag(n) OVER (ORDER BY day) AS before, lead(n) OVER (ORDER BY day) AS after, first_value(n) OVER (ORDER BY day) AS first, CAST(sum(n) OVER (ORDER BY day ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM x")
    from bicount.operators import community

    add("window_top_partners", lambda s, d: community.top_partners(su(s, d), 3).select("u", "v", "xi", "place"), f"{SU}, p AS ({Q.PAIRS}), b AS (SELECT u, v, xi FROM p UNION ALL SELECT v, u, xi FROM p) SELECT u, v, xi, CAST(place AS INT) AS place FROM (SELECT u, v, xi, row_number() OVER (PARTITION BY u ORDER BY xi DESC, v) AS place FROM b) WHERE place <= 3")
    add("sort_offset", lambda s, d: G.degrees(pu(s, d)).orderBy(F.desc("d"), "id").offset(5).limit(10), f"{P} SELECT l AS id, count(*) AS d FROM e GROUP BY l ORDER BY d DESC, id LIMIT 10 OFFSET 5")
    add("sort_global_ranks", lambda s, d: G.ranked(up(s, d).edges, "l", "r"), f"{UP} SELECT l, r, row_number() OVER (ORDER BY l, r) - 1 AS rank FROM e")
    sets = {"union": ("union", "UNION"), "intersect": ("intersect", "INTERSECT"), "except": ("subtract", "EXCEPT")}
    for name, (method, word) in sets.items():
        add(f"set_{name}_years", lambda s, d, m=method: getattr(y97(s, d).edges, m)(y97(s, d, 1998).edges).distinct(), f"({ysql(1997)}) {word} ({ysql(1998)})")
    add("set_union_all_years", lambda s, d: y97(s, d).edges.unionByName(y97(s, d, 1998).edges), f"({ysql(1997)}) UNION ALL ({ysql(1998)})")
    add("set_symmetric_difference", lambda s, d: (a := y97(s, d).edges).exceptAll(b := y97(s, d, 1998).edges).unionByName(b.exceptAll(a)), f"(({ysql(1997)}) EXCEPT ({ysql(1998)})) UNION ALL (({ysql(1998)}) EXCEPT ({ysql(1997)}))")
    add("preprocess_dirty_edges", lambda s, d: _dirty(s, d), f"{SU} SELECT l, r FROM e")
    add("preprocess_relabel", lambda s, d: G.profile(G.relabel(up(s, d))[0]), f"{UP} {Q.PROFILE}")

    # functions
    add("function_sql_local", lambda s, d: _sql_functions(s, su(s, d)), f"{SU} SELECT u, v, xi, xi*(xi-1)//2 AS bf FROM ({Q.PAIRS})")
    add("function_vectorised_overlap", lambda s, d: _vectorised(up(s, d)), f"{UP} SELECT u, v, xi AS built_in, xi AS vectorised FROM ({Q.PAIRS})")
    add("function_table_wedges", lambda s, d: _lateral_wedges(s, pl(s, d)), f"{PL} SELECT a.r AS x, a.l AS a, b.l AS c FROM e a JOIN e b ON a.r = b.r AND a.l < b.l")
    add("function_data_source", lambda s, d: _generated(s), "SELECT DISTINCT CAST(floor(CAST(CAST('0x' || substr(md5('42:' || i || ':0'), 1, 15) AS BIGINT) AS DOUBLE) / 1152921504606846976::DOUBLE * 50) AS BIGINT) + 1 AS l, CAST(floor(CAST(CAST('0x' || substr(md5('42:' || i || ':1'), 1, 15) AS BIGINT) AS DOUBLE) / 1152921504606846976::DOUBLE * 60) AS BIGINT) + 1 AS r FROM range(1000) g(i)")
    add("function_jaccard", lambda s, d: _similarity(su(s, d)), f"{SU}, d AS (SELECT l, count(*) AS d FROM e GROUP BY l) SELECT u, v, printf('%.6e', CAST(xi AS DOUBLE)/(x.d+y.d-xi)) AS jaccard, printf('%.6e', xi/sqrt(CAST(x.d*y.d AS DOUBLE))) AS cosine FROM ({Q.PAIRS}) p JOIN d x ON x.l = u JOIN d y ON y.l = v")
    add("function_term_map", lambda s, d: _term_map(s, d), "SELECT conv_id, CAST(count(*) AS INT) AS n_terms, max(n) AS most FROM (SELECT conv_id, w, count(*) AS n FROM (SELECT conv_id, unnest(regexp_split_to_array(lower(text), '[^\\p{L}]+')) AS w FROM conversations) WHERE w <> '' GROUP BY conv_id, w) GROUP BY conv_id")

    # streams
    add("stream_dedupe", lambda s, d: _streamed(s, d, lambda e: E.dedupe_edges(E.with_lateness(e, "400 days")).select("l", "r")), f"{UP} SELECT l, r FROM e")
    add("stream_degrees", lambda s, d: _streamed(s, d, lambda e: E.stream_degrees(e), "complete"), "SELECT user_id AS l, count(*) AS d FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL AND user_id IS NOT NULL GROUP BY user_id")
    add("stream_reservoir", lambda s, d: _streamed(s, d, lambda e: E.stream_reservoir(e, 20), "update"))
    add("stream_static_join", lambda s, d: _streamed(s, d, lambda e: E.with_profiles(e, G.degrees(up(s, d))).select("l", "r", "d")).distinct(), f"{UP} SELECT e.l, e.r, d FROM e JOIN (SELECT l, count(*) AS d FROM e GROUP BY l) x ON x.l = e.l")
    for kind in ("tumbling", "sliding", "session"):
        add(f"stream_window_{kind}", lambda s, d, k=kind: _windowed(s, d, k))
    add("reservoir_batch", lambda s, d: E.reservoir(up(s, d).edges, 50), f"{UP} SELECT l, r, CAST('0x' || substr(md5('42:' || l || ':' || r), 1, 15) AS BIGINT) AS h FROM e ORDER BY h, l, r LIMIT 50")


def _wedges_per_centre(g: G.BipartiteGraph, hint: str) -> DataFrame:
    a, b = g.edges.select(F.col("r").alias("x"), F.col("l").alias("a")), g.edges.select(F.col("r").alias("x"), F.col("l").alias("b"))
    return a.join(b.hint(hint), "x").where("a < b").groupBy("x").agg(F.count("*").alias("n"))


def _edges_by_nation(s: SparkSession, d: str) -> DataFrame:
    c, n = T.load(s, d, "customer"), T.load(s, d, "nation")  # 25 nations
    return T.purchase(s, d).edges.join(c, F.col("l") == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey).groupBy("n_name").agg(F.count("*").alias("m"))


def _by_place(s: SparkSession, d: str) -> DataFrame:
    c, n, r = (T.load(s, d, t) for t in ("customer", "nation", "region"))
    return T.purchase(s, d).edges.join(c, F.col("l") == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)


def _orders(s: SparkSession, d: str) -> DataFrame:
    o, c = T.load(s, d, "orders"), T.load(s, d, "customer")
    return o.join(c, o.o_custkey == c.c_custkey)


def _deg(g: G.BipartiteGraph, name: str) -> DataFrame:
    return G.degrees(g).withColumnRenamed("d", name)


def _bf_nation(s: SparkSession, d: str) -> DataFrame:
    c = T.load(s, d, "customer", "c_custkey", "c_nationkey")
    return exact.butterflies_per_vertex(T.purchase(s, d)).join(c, F.col("id") == c.c_custkey)


def _degree_bands(g: G.BipartiteGraph) -> DataFrame:
    """Range join with four stated intervals."""
    bands = g.edges.sparkSession.createDataFrame([(0, 0, 20), (1, 20, 40), (2, 40, 60), (3, 60, 1_000_000)], "band int, lo long, hi long")
    deg = G.degrees(g)
    return deg.join(F.broadcast(bands), (deg.d >= bands.lo) & (deg.d < bands.hi)).groupBy("band").agg(F.count("*").alias("n"))


def _as_of(s: SparkSession, d: str) -> DataFrame:
    """Each event of a user with the time of that user's last earlier event of another type."""
    ev = T.load(s, d, "events", "event_id", "ts", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    first = F.min("event_type").over(Window.partitionBy("user_id"))
    rows = ev.withColumn("mark", F.when(F.col("event_type") == first, F.col("ts")))
    return rows.select("event_id", F.last("mark", ignorenulls=True).over(w).alias("last_seen"))


def _coactive(s: SparkSession, d: str) -> DataFrame:
    ev = T.load(s, d, "events", "ts", "user_id", "event_type")
    a, b = ev.alias("a"), ev.alias("b")
    hour = F.expr("interval 1 hour")
    on = (F.col("a.event_type") == F.col("b.event_type")) & (F.col("a.user_id") < F.col("b.user_id")) & F.col("b.ts").between(F.col("a.ts") - hour, F.col("a.ts") + hour)
    return a.join(b, on).groupBy(F.col("a.user_id").alias("u"), F.col("b.user_id").alias("v")).agg(F.count("*").alias("n"))


def _daily(s: SparkSession, d: str) -> DataFrame:
    return T.user_prop(s, d, by_day=True).edges.groupBy("day").agg(F.count("*").alias("n"))


def _daily_frames(s: SparkSession, d: str) -> DataFrame:
    day = Window.orderBy("day")  # one row a day
    upto = day.rowsBetween(Window.unboundedPreceding, 0)
    return _daily(s, d).select("day", "n", F.sum("n").over(day.rowsBetween(-2, 0)).alias("n3"), F.lag("n").over(day).alias("before"), F.lead("n").over(day).alias("after"), F.first_value("n").over(day).alias("first"), F.sum("n").over(upto).alias("running"))


def _nation_ranks(s: SparkSession, d: str) -> DataFrame:
    by = Window.partitionBy("c_nationkey").orderBy(F.desc("bf"))
    full = Window.partitionBy("c_nationkey").orderBy(F.desc("bf"), "id")
    return _bf_nation(s, d).select("id", F.row_number().over(full).alias("rn"), F.rank().over(by).alias("rk"), F.dense_rank().over(by).alias("dr"), F.ntile(4).over(full).alias("q"))


def _dirty(s: SparkSession, d: str) -> DataFrame:
    raw = T.load(s, d, "lineitem", "l_suppkey", "l_partkey")
    nulls = raw.select(F.lit(None).cast("long").alias("l_suppkey"), "l_partkey").limit(10)
    return G.build_graph(raw.unionByName(raw).unionByName(nulls), "l_suppkey", "l_partkey").edges


def _sql_functions(s: SparkSession, g: G.BipartiteGraph) -> DataFrame:
    local.register(s)
    G.pair_overlaps(g).createOrReplaceTempView("bicount_pairs")
    return s.sql("SELECT u, v, xi, bfly_local(xi) AS bf FROM bicount_pairs")


def _vectorised(g: G.BipartiteGraph) -> DataFrame:
    n = G.adjacency(g)
    pairs = G.pair_overlaps(g).join(n.select(F.col("id").alias("u"), F.col("nbrs").alias("nu")), "u").join(n.select(F.col("id").alias("v"), F.col("nbrs").alias("nv")), "v")
    return udfs.overlaps_with(pairs).select("u", "v", "built_in", "vectorised")


def _lateral_wedges(s: SparkSession, g: G.BipartiteGraph) -> DataFrame:
    s.udtf.register("wedges_of", udfs.WedgesOf)
    G.adjacency(g, "r").createOrReplaceTempView("bicount_adjacency")
    return s.sql("SELECT id AS x, w.a, w.c FROM bicount_adjacency, LATERAL wedges_of(nbrs) w")


def _generated(s: SparkSession) -> DataFrame:
    s.dataSource.register(udfs.SyntheticBipartite)
    return s.read.format("bipartite_synthetic").options(n_l="50", n_r="60", m="1000").load().distinct()


def _similarity(g: G.BipartiteGraph) -> DataFrame:
    deg = G.degrees(g)
    p = G.pair_overlaps(g).join(deg.select(F.col("id").alias("u"), F.col("d").alias("du")), "u").join(deg.select(F.col("id").alias("v"), F.col("d").alias("dv")), "v")
    e = lambda x: F.format_string("%.6e", x)
    return p.select("u", "v", e(F.col("xi") / (F.col("du") + F.col("dv") - F.col("xi")).cast("double")).alias("jaccard"), e(F.col("xi") / F.sqrt((F.col("du") * F.col("dv")).cast("double"))).alias("cosine"))


def _term_map(s: SparkSession, d: str) -> DataFrame:
    """Term counts of each conversation as a map, and its commonest count."""
    c = T.load(s, d, "conversations", "conv_id", "text").select("conv_id", F.explode(F.split(F.lower("text"), r"[^\p{L}]+")).alias("w")).where("w <> ''")
    m = c.groupBy("conv_id", "w").agg(F.count("*").alias("n")).groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("w", "n"))).alias("terms"))
    return m.select("conv_id", F.size("terms").alias("n_terms"), F.array_max(F.map_values("terms")).alias("most"))


def _windowed(s: SparkSession, d: str, kind: str) -> DataFrame:
    """Windowed edges of a stream, counted per window by the batch operators."""
    rows = _streamed(s, d, lambda e: E.windowed_edges(E.with_lateness(e, "1 hour"), kind))
    return E.window_counts(rows)
