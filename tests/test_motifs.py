import itertools
import math

import pytest
from pyspark.sql import functions as F

from bicount.operators import coefficients, community, draws, exact, features, generate, graph, measures, sampling, theory
from bicount.operators import workloads as B
from bicount.operators import experiments, overlap
from bicount.operators.overlap import pair_overlap, pair_overlap_arrays, triple_overlap
from bicount.sources.scratch import stash

FIG2 = {1: [1, 2, 3, 4], 2: [1, 2, 3], 3: [2, 3, 4, 5], 4: [4, 5], 5: [5, 6]}


def make(spark, adjacency, extra=()):
    rows = [(u, x) for u, xs in adjacency.items() for x in xs] + list(extra)
    return graph.build_graph(spark.createDataFrame(rows, "a long, b long"), "a", "b")


@pytest.fixture(scope="module")
def fig2(spark):
    return make(spark, FIG2)


def total(df):
    return int(df.first()["total"])


def test_fig2_counts(fig2):
    assert total(exact.butterflies(fig2)) == total(exact.butterflies(fig2.flip())) == total(exact.butterflies_priority(fig2)) == 8
    assert exact.enumerate_butterflies(fig2).count() == exact.enumerate_bitriangles(fig2).count() == 8
    for g in (fig2, fig2.flip()):
        assert total(exact.bitriangles(g)) == total(exact.bitriangles_join(g)) == 8
    assert total(exact.three_paths(fig2)) == 61
    assert total(exact.four_paths(fig2)) == total(exact.four_paths_pairs(fig2)) == 54
    assert total(exact.four_paths(fig2.flip())) == 38
    assert exact.priority_wedges(fig2).count() == 17
    assert exact.butterfly_coefficient(fig2).first()["value"] == pytest.approx(32 / 61)
    assert exact.bitriangle_coefficient(fig2).first()["value"] == pytest.approx(24 / 54)
    assert exact.bitriangle_coefficient(fig2, "l").first()["value"] == pytest.approx(24 / 38)
    assert exact.naive_coefficient(fig2).first()["value"] == pytest.approx(32 / 61)


def test_fig2_local_counts(fig2):
    get = lambda df: [int(r[1]) for r in df.orderBy("id").collect()]
    assert get(exact.butterflies_per_vertex(fig2)) == [6, 4, 5, 1, 0]
    assert get(exact.butterflies_per_vertex(fig2, "r")) == [2, 5, 5, 3, 1, 0]
    assert get(exact.bitriangles_per_vertex(fig2)) == [8, 6, 8, 2, 0]
    assert get(exact.bitriangles_per_vertex(fig2, "r")) == [4, 6, 6, 6, 2, 0]
    edges = {(r.l, r.r): int(r.bt) for r in exact.bitriangles_per_edge(fig2).collect()}
    assert edges[1, 4] == 6 and edges[3, 3] == 5 and edges[5, 5] == 0 and sum(edges.values()) == 48
    assert sum(r.bf for r in exact.butterflies_per_edge(fig2).collect()) == 32


def cycles_by_hand(adjacency, k):
    """Vertex sets (left, right) of every butterfly (k = 2) or bi-triangle (k = 3), one entry a cycle."""
    out = []
    for left in itertools.combinations(sorted(adjacency), k):
        common = lambda a, b: set(adjacency[a]) & set(adjacency[b])
        if k == 2:
            out += [(set(left), set(pair)) for pair in itertools.combinations(sorted(common(*left)), 2)]
        else:
            u, v, w = left
            out += [(set(left), {x, y, z}) for x in common(u, v) for y in common(v, w) for z in common(u, w) if len({x, y, z}) == 3]
    return out


@pytest.mark.parametrize("left,right", [((), ()), ((1,), ()), ((), (3,)), ((1, 2), ()), ((1, 2, 3), ()), ((1, 2, 3, 4), ()), ((1,), (3,)), ((1,), (5,)), ((1, 3), (4,)), ((1,), (2, 3)), ((1, 3), (3, 4)), ((), (2, 3)), ((1, 2, 3), (2, 3, 4)), ((5,), ()), ((99,), (1,))])
def test_counts_through_vertex_sets(fig2, left, right):
    for k, count in ((2, exact.butterflies_through), (3, exact.bitriangles_through)):
        want = sum(set(left) <= a and set(right) <= b for a, b in cycles_by_hand(FIG2, k))
        assert total(count(fig2, left, right)) == want


def test_hubs_are_dealt_out(spark, monkeypatch):
    """Counts do not depend on where a vertex counts as a hub, and no join key pairs up a whole one."""
    adjacency = {u: [1, 2] + [10 + u % 7, 20 + u % 5] for u in range(1, 61)}
    g = make(spark, adjacency)
    want = total(exact.butterflies(g))
    monkeypatch.setattr(graph, "HUB", 8)
    assert total(exact.butterflies(g)) == want
    pairs = {(r.u, r.v): r.xi for r in graph.pair_overlaps(g).collect()}
    assert pairs == {(u, v): len(set(adjacency[u]) & set(adjacency[v])) for u, v in itertools.combinations(adjacency, 2)}


def test_ranks_of_a_hub(spark):
    """100,000 edges of one vertex: ranks are gapless and lie in several tasks."""
    e = spark.range(100_000).select(F.lit(7).cast("long").alias("l"), F.col("id").alias("r")).unionByName(spark.range(50).select(F.col("id").alias("l"), F.lit(-1).cast("long").alias("r")))
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    r = graph.ranked(e, "l", "r")
    spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert r.agg(F.count("*"), F.countDistinct("rank"), F.min("rank"), F.max("rank")).first()[:] == (100_050, 100_050, 0, 100_049)
    assert r.where("l = 7").select(F.input_file_name()).distinct().count() > 1
    assert r.where("rank = 3").first()[:2] == (3, -1) and r.where("l = 7 and r = 5").first()["rank"] == 7 + 5 + 1


def test_isolated_left_vertices_count_zero(fig2):
    est = sampling.median_of_means(sampling.uniform_pair_draws(fig2, 6000, 3, n_left=10)).first()["estimate"]
    assert est == pytest.approx(8, rel=0.15)
    rows = sampling.uniform_pair_draws(fig2, 400, 1, n_left=10).collect()
    assert len(rows) == 400 and any(r.u is None for r in rows)


@pytest.mark.parametrize("method,want", [("uniform_pair", 8), ("degree_pair", 8), ("edge", 8), ("degree_triple", 8), ("edge_bitriangles", 8)])
def test_estimates_per_graph_key(spark, fig2, method, want):
    """Two graphs under one key column: each has its own draws and the estimate it has alone."""
    other = make(spark, {1: [1, 2, 3], 2: [1, 2, 3], 9: [1, 9]})
    two = fig2.edges.select(F.lit("a").alias("g"), "l", "r").unionByName(other.edges.select(F.lit("b").alias("g"), "l", "r"))
    got = {r.g: r.estimate for r in sampling.estimate(graph.BipartiteGraph(two, ("g",)), method, 600, 3, "l").collect()}
    assert got["a"] == pytest.approx(sampling.estimate(fig2, method, 600, 3, "l").first()["estimate"])
    assert got["b"] == pytest.approx(sampling.estimate(other, method, 600, 3, "l").first()["estimate"])
    assert got["a"] == pytest.approx(want, rel=0.4)


def test_sampled_coefficients_per_graph_key(spark, fig2):
    two = graph.BipartiteGraph(fig2.edges.select(F.explode(F.array(F.lit("a"), F.lit("b"))).alias("g"), "l", "r"), ("g",))
    for f, want in ((coefficients.butterfly_coefficient, 32 / 61), (coefficients.bitriangle_coefficient, 24 / 54)):
        assert {r.g: r.value for r in f(two, 3000, 3).collect()} == {"a": pytest.approx(want, rel=0.15), "b": pytest.approx(want, rel=0.15)}


def test_a_sampler_scans_the_stored_edges_twice(fig2, monkeypatch):
    """One scan looks up all draws, one takes the drawn vertices' edges; nothing else reads the graph."""
    g = graph.prepare(fig2)
    path = g.edges.inputFiles()[0].rsplit("/", 1)[0].split("/")[-1]
    written = []
    for module in (sampling, overlap):
        monkeypatch.setattr(module, "stash", lambda df, label: written.append((label, df._jdf.queryExecution().executedPlan().toString().count("FileScan"))) or stash(df, label))
    rows = sampling.degree_pair_draws(g, 50, 2)
    assert rows.count() == 100
    assert path not in rows._jdf.queryExecution().executedPlan().toString()  # what is left reads the drawn part alone
    assert [label for label, _ in written] == ["draws", "drawn"] and written[0][1] == 1


def test_edges_expand_from_the_cheaper_end(spark):
    star = {1: list(range(100, 160)) + [1], 2: [1, 2], 3: [1, 2], **{10 + i: [100 + i, 300] for i in range(5)}}
    g = make(spark, star)
    ends = {(r.u, r.r): (r.from_r, r.from_u) for r in sampling.edge_ends(g, g.edges.select(F.col("l").alias("u"), "r")).collect()}
    deg_l, deg_r = {u: len(x) for u, x in star.items()}, {}
    for u, xs in star.items():
        for x in xs:
            deg_r[x] = deg_r.get(x, 0) + 1
    for u, xs in star.items():
        for x in xs:
            assert ends[u, x] == (sum(deg_l[v] for v in star if x in star[v]), sum(deg_r[y] for y in xs))
    got = {(r.u, r.r): (r.local, r.work) for r in sampling.edge_butterflies(g, g.edges.select(F.col("l").alias("u"), "r")).collect()}
    want = {(r.l, r.r): r.bf for r in exact.butterflies_per_edge(g).collect()}
    assert {k: v[0] for k, v in got.items()} == want and all(got[k][1] == min(ends[k]) for k in got)


def test_statistics(fig2):
    p = graph.profile(fig2).first()
    assert (p.m, p.n_l, p.n_r, p.s2_l, p.s2_r, p.wedges_l, p.wedges_r) == (15, 5, 6, 49, 41, 17, 13)
    assert graph.choose_side(fig2) == "r"
    assert {r.id: r.nbrs for r in graph.adjacency(fig2).collect()} == FIG2


@pytest.mark.parametrize("a,b", [(2, 2), (3, 3), (4, 5)])
def test_complete_graphs(spark, a, b):
    g = make(spark, {u: range(1, b + 1) for u in range(1, a + 1)})
    c = math.comb
    assert total(exact.butterflies(g)) == c(a, 2) * c(b, 2)
    assert total(exact.bitriangles(g)) == 6 * c(a, 3) * c(b, 3)
    assert total(exact.three_paths(g)) == a * b * (a - 1) * (b - 1)
    assert exact.butterfly_coefficient(g).first()["value"] == 1
    if a == b == 3:
        assert exact.bitriangle_coefficient(g).first()["value"] == 1


def test_small_graphs(spark):
    cycle = make(spark, {1: [1, 2], 2: [2, 3], 3: [3, 1]})
    assert (total(exact.butterflies(cycle)), total(exact.bitriangles(cycle)), total(exact.three_paths(cycle))) == (0, 1, 6)
    star = make(spark, {1: [1, 2, 3]})
    assert exact.butterfly_coefficient(star).first()["value"] is None
    empty = make(spark, {})
    assert total(exact.butterflies(empty)) == total(exact.bitriangles(empty)) == 0
    for m in ("degree_pair", "uniform_pair", "degree_triple", "uniform_triple", "vertex", "edge", "wedge", "edge_three_paths"):
        assert sampling.estimate(empty, m, 10, 2).first()["estimate"] == 0


def test_preprocessing(spark):
    rows = [(u, x) for u, xs in FIG2.items() for x in xs] * 2 + [(None, 1), (1, None)]
    g = graph.build_graph(spark.createDataFrame(rows, "a long, b long"), "a", "b")
    assert total(exact.butterflies(g)) == 8 and g.edges.count() == 15
    loops = graph.build_graph(spark.createDataFrame([(1, 1), (1, 2)], "a long, b long"), "a", "b", shared_ids=True)
    assert {tuple(r) for r in loops.edges.collect()} == {(1, 2), (2, 1)}
    dense, left, right = graph.relabel(g)
    assert total(exact.bitriangles(dense)) == 8 and left.agg(F.max("id")).first()[0] == 5
    assert graph.thin(g, 1.0).edges.count() == 15 and graph.thin(g, 0.0).edges.count() == 0


def test_graph_collections_add_up(spark, fig2):
    two = fig2.edges.select(F.explode(F.array(F.lit("a"), F.lit("b"))).alias("g"), "l", "r")
    g = graph.BipartiteGraph(two, ("g",))
    for f, want in ((exact.butterflies, 8), (exact.bitriangles, 8), (exact.three_paths, 61), (exact.four_paths, 54)):
        assert {r.g: int(r.total) for r in f(g).collect()} == {"a": want, "b": want}


def expectation(spark, g, weighted, k, value):
    """Mean and variance of an estimator over all its draws with their probabilities."""
    deg = {r.id: r.d for r in graph.degrees(g).collect()}
    m, ids = sum(deg.values()), sorted(deg)
    pick = itertools.product(ids, repeat=k) if weighted else itertools.permutations(ids, k)
    draws_ = list(pick)
    rows = spark.createDataFrame([(i, 0, *d) for i, d in enumerate(draws_)], "draw long, rep int, " + ", ".join(f"{n} long" for n in "uvw"[:k]))
    local = {}
    if k == 2:
        for r in pair_overlap(g, rows).collect():
            local[r.u, r.v] = value(r.xi)
    else:
        for r in triple_overlap(g, rows).collect():
            local[r.u, r.v, r.w] = r.a * r.b * r.c - (r.a + r.b + r.c - 2) * r.t
    mean = square = 0.0
    for d in draws_:
        f = local.get(d, 0)
        if weighted:
            p = math.prod(deg[x] / m for x in d)
            est = f / (math.factorial(k) * p)
        else:
            p = 1 / len(draws_)
            est = f * math.comb(len(ids), k)
        mean += p * est
        square += p * est * est
    return mean, square - mean * mean


def test_estimators_are_unbiased_with_the_stated_variance(spark, fig2):
    bf = lambda x: x * (x - 1) // 2
    v2, v3 = theory.variance_pairs(fig2).first(), theory.variance_triples(fig2).first()
    for weighted, k, var in ((False, 2, v2.var_uniform), (True, 2, v2.var_degree), (False, 3, v3.var_uniform), (True, 3, v3.var_degree)):
        mean, variance = expectation(spark, fig2, weighted, k, bf)
        assert mean == pytest.approx(8) and variance == pytest.approx(var)
    assert (v2.var_uniform, v2.var_degree, v3.var_uniform, v3.var_degree) == pytest.approx((136, 107.09375, 336, 428.1875))
    assert v2.var_uniform <= v2.bound_uniform == 200 and v2.var_degree <= v2.bound_degree
    assert v3.var_uniform <= v3.bound_uniform and v3.var_degree <= v3.bound_degree
    ve = theory.variance_edges(fig2).first()
    per = [r.bf for r in exact.butterflies_per_edge(fig2).collect()]
    assert ve.var_edge == pytest.approx(sum((15 * b / 4) ** 2 for b in per) / 15 - 64)


def test_unordered_bound_would_fail(spark):
    g = make(spark, {1: [1, 2, 3, 4], 2: [1, 2, 3, 4], 3: [5], 4: [6], 5: [7]})
    v = theory.variance_pairs(g).first()
    assert v.bf == 6 and v.var_uniform == 324 and v.bound_uniform == 360 > 210


def test_printed_triple_term_is_not_used(spark):
    from bicount.functions.local import bitriangle_local

    row = spark.createDataFrame([(3, 2, 2, 2)], "a long, b long, c long, t long").select(bitriangle_local("a", "b", "c", "t")).first()
    assert row[0] == 2


def test_one_weighted_draw(fig2, spark):
    rows = spark.createDataFrame([(0, 0, 2, 3)], "rep int, draw long, u long, v long")
    r = sampling._pair_rows(fig2, rows).first()
    assert 15 * 15 / (2 * r.d_u * r.d_v) * r.xi * (r.xi - 1) / 2 == 9.375


@pytest.mark.parametrize("method,want", [("uniform_pair", 8), ("degree_pair", 8), ("vertex", 8), ("edge", 8), ("edge_probe", 8), ("wedge", 8), ("uniform_triple", 8), ("degree_triple", 8), ("vertex_bitriangles", 8), ("edge_bitriangles", 8), ("wedge_bitriangles", 8), ("edge_three_paths", 61), ("degree_pair_four_paths", 54), ("uniform_pair_four_paths", 54)])
def test_samplers_come_near(fig2, method, want):
    est = sampling.estimate(fig2, method, 4000, 3, "l").first()["estimate"]
    assert est == pytest.approx(want, rel=0.12)


def test_overlap_forms_agree(spark, fig2):
    pairs = spark.createDataFrame(list(itertools.combinations(range(1, 6), 2)), "u long, v long")
    a = {(r.u, r.v): r.xi for r in pair_overlap(fig2, pairs).collect()}
    assert a == {(r.u, r.v): r.xi for r in pair_overlap_arrays(fig2, pairs).collect()}
    assert a[1, 2] == a[1, 3] == 3 and a[2, 3] == 2 and a[1, 5] == 0
    assert B.overlap_forms(fig2).first()["different"] == 0


def test_draws_do_not_depend_on_partitions(spark, fig2):
    one = draws.degree_vertices(fig2, 50, 2, 2).orderBy("rep", "draw").collect()
    again = draws.degree_vertices(graph.BipartiteGraph(fig2.edges.repartition(7)), 50, 2, 2).orderBy("rep", "draw").collect()
    assert one == again
    apart = draws.uniform_vertices(fig2, 300, 1, 3).collect()
    assert len(apart) == 300 and all(len({r.u, r.v, r.w}) == 3 for r in apart)


def test_golden_samples(spark):
    from bicount.sources import tables as T

    d = "/root/testdata/sf0.01"
    g = T.user_prop(spark, d)
    got = [sampling.estimate(g, m, 2000, 5, "l").first()["estimate"] for m in ("degree_pair", "degree_triple", "degree_pair_four_paths", "edge_three_paths")]
    assert got == pytest.approx([3.12386e6, 7.16148e9, 6.11605e8, 2.55494e7], rel=1e-5)


def test_theory(spark, fig2):
    assert theory.draws_needed(100.0, 10.0, 0.1, 1 / 32) == 3200
    assert theory.failure_bound(100.0, 3200, 0.1, 10.0) == pytest.approx(1 / 32)
    assert theory.zeta(1.0, 3) == pytest.approx(11 / 6)
    z = theory.zeta_frame(spark, [0.5, 1.0, 2.0], 50).collect() + theory.zeta_limits(spark, [-2.0, -1.0, 0.0, 0.5, 1.0, 1.5, 3.0], 50).collect()
    assert all(r.lower <= r.zeta <= r.upper for r in z)
    n, m = theory.powerlaw_sizes(3.0, 1.5, 10)
    g = generate.powerlaw_bipartite(spark, 3.0, 1.5, 10, 101)
    p = graph.profile(g).first()
    assert p.n_l <= n and p.m <= m and p.max_l <= 10
    assert theory.expected_overlap(4, 3, 6) == 2 and theory.overlap_tail(10, 0.5) == pytest.approx(math.exp(-5))
    assert theory.predicted_ratios(fig2).first()["edge_to_pair"] == pytest.approx(15 / 11)
    t, mean, _ = theory.pilot_plan(lambda t, c: sampling.degree_pair_draws(fig2, t, c), 0.1, 500)
    assert t > 10 and mean == pytest.approx(8, rel=0.3)


def test_measures(fig2):
    rows = sampling.degree_pair_draws(fig2, 2000, 5)
    curve = {r.t: r.median_error for r in measures.error_curve(rows, 8.0, [50, 2000]).collect()}
    assert curve[2000] < max(curve[50], 0.1)
    assert 0 <= measures.coverage(rows, 8.0, 0.2).first()["coverage"] <= 1
    assert measures.work(rows).first()["entries_per_draw"] == pytest.approx(2 * 49 / 15, rel=0.1)
    seconds, t, error = measures.time_to_error(fig2, "degree_pair", 8.0, 0.2, c=5, start=500)
    assert seconds > 0 and t >= 500 and error <= 0.2
    assert math.isinf(measures.time_to_error(fig2, "degree_pair", 8.0, 0.0, cap=0.01, c=5)[0])


def test_coefficients(fig2):
    assert coefficients.butterfly_coefficient(fig2, 4000, 3).first()["value"] == pytest.approx(32 / 61, rel=0.12)
    assert coefficients.bitriangle_coefficient(fig2, 4000, 3).first()["value"] == pytest.approx(24 / 54, rel=0.15)
    assert coefficients.four_paths_via_butterflies(fig2, 4000, 3).first()["estimate"] == pytest.approx(54, rel=0.05)
    assert coefficients.split_budget(2.0, 0.01, 0.001) == (100, 1000)


def test_communities(spark, fig2):
    two = make(spark, {1: [1, 2], 2: [1, 2], 11: [11, 12], 12: [11, 12]})
    labels = community.label_propagation(two, 4)
    assert labels.select("label").distinct().count() == 2
    assert community.modularity(two, labels).first()["modularity"] == pytest.approx(0.5)
    assert community.wing(fig2, 1).edges.count() == 13
    core = community.alpha_beta_core(fig2, 2, 2).edges
    assert core.groupBy("l").count().agg(F.min("count")).first()[0] >= 2
    assert community.top_pairs(fig2, 1).first()["bf"] == 3


def test_features(spark, fig2):
    g = graph.BipartiteGraph(fig2.edges.select(F.lit("a").alias("g"), "l", "r"), ("g",))
    e = features.graphlet_features(g).first()
    assert (e.f_butterfly, e.f_path3, e.f_star_l, e.f_star_r) == (8, 61, 9, 4)
    a = features.graphlet_features(g, "approx", 3000).first()
    assert a.f_butterfly == pytest.approx(8, rel=0.15) and a.f_path3 == pytest.approx(61, rel=0.1) and a.f_star_l == pytest.approx(9, rel=0.15) and a.f_star_r == pytest.approx(4, rel=0.2)
    assert features.graphlet_kernel(features.graphlet_features(g), "g").first()["k"] == pytest.approx(1)


def test_workloads(fig2):
    rows = {r.method: r for r in B.compare_methods(fig2, ["degree_pair", "edge"], exact.butterflies(fig2), 1500, 3).collect()}
    assert rows["degree_pair"].error < 0.2 and rows["edge"].error < 0.2
    assert rows["degree_pair"].relative_variance == pytest.approx(107.09375 / 64, rel=0.3)
    sides = {r.side: r for r in B.compare_sides(fig2).collect()}
    assert sides["r"].chosen and not sides["l"].chosen and (sides["l"].s2, sides["r"].s2) == (49, 41)


def test_experiments(spark, fig2):
    rows = experiments.error_time(fig2, ("degree_pair", "edge"), exact.butterflies, (20, 400), 9).collect()
    assert [(r.method, r.t) for r in rows] == [("degree_pair", 20), ("degree_pair", 400), ("edge", 20), ("edge", 400)]
    assert all(r.seconds > 0 and r.entries > 0 for r in rows) and rows[1].error < 0.3
    r = experiments.against_exact(fig2, "degree_pair", exact.butterflies_priority, 0.1, 9).first()
    assert r.error <= 0.1 and r.speed_up == pytest.approx(r.exact_seconds / r.seconds)
    curve = experiments.coefficient_curve(fig2, "butterfly", ("degree_pair",), (50, 2000), 5).collect()
    assert [x.method for x in curve] == ["exact", "degree_pair", "degree_pair"] and curve[-1].error < 0.2
    errors = {x.method: x for x in experiments.run_errors(fig2, ("degree_pair", "uniform_pair"), exact.butterflies(fig2), 200).collect()}
    assert errors["degree_pair"].relative_variance == pytest.approx(107.09375 / 64, rel=0.2)
    grown = experiments.synthetic_times(spark, [(30, 30, 200)], ("degree_pair",), exact.butterflies, eps=0.3, c=3).first()
    assert grown.n_l == 30 and grown.seconds > 0
    quality = experiments.cluster_quality(fig2, experiments.clusterers(fig2, 2, 2), 500, 3, "butterfly").collect()
    assert {x.clusterer for x in quality} == {"label_propagation", "hashed"}
    assert {x.way for x in experiments.library_call(fig2, 500, 3).collect()} == {"listed paths", "exact counters", "sampled"}


def test_budgets_and_plans(fig2):
    assert coefficients.butterfly_coefficient(fig2, budget=1.0).first()["value"] == pytest.approx(32 / 61, rel=0.4)
    planned = theory.run_planned(fig2, "degree_pair", 0.2).first()
    assert planned.draws > 100 and planned.estimate == pytest.approx(8, rel=0.3)
