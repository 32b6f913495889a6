"""Registered queries and, where SQL can say the same, their independent SQL.

Totals are BIGINT; estimates and ratios are printed with seven significant digits, so
that two engines' summation orders don't show (a factor next to 1 keeps exact halves
from being rounded two ways).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bicount.functions import udfs
from bicount.operators import workloads as B
from bicount.operators import coefficients, community, exact, experiments, features, generate, measures, theory
from bicount.operators import graph as G
from bicount.operators import sampling as S
from bicount.plans import sqltext as Q
from bicount.sources import tables as T

Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}

RUNS, DRAWS = 5, 2000
ALL = tuple(T.GRAPHS)
#: Graph and side whose left has at most a few hundred vertices, so that triples can be listed.
TRIPLES = (("supply", "l"), ("cust_supp", "r"), ("user_prop", "r"), ("conv_token", "l"), ("vec_dim", "r"), ("user_type", "r"), ("page_link", "l"))
SAMPLED = (("purchase", "l"), ("purchase", "r"), ("user_prop", "l"), ("user_prop", "r"), ("conv_token", "l"), ("supply", "r"), ("cust_supp", "l"))


def add(name: str, query: Query, sql: str | None = None) -> None:
    _queries[name] = query
    if sql is not None:
        _sql[name] = sql


def digits(x: Column | str) -> Column:
    x = (F.col(x) if isinstance(x, str) else x).cast("double")
    return F.when(x.isNotNull(), F.format_string("%.6e", x * 1.000000001))


def big(df: DataFrame, name: str = "total") -> DataFrame:
    return df.select(*[c for c in df.columns if c != name], F.col(name).cast("long").alias(name))


def graph(name: str, side: str = "l") -> Callable[[SparkSession, str], G.BipartiteGraph]:
    return lambda s, d: T.GRAPHS[name](s, d).on(side)


_prepared: dict[tuple[str, str, str, str], G.PreparedGraph] = {}


def loaded(name: str, side: str = "l") -> Callable[[SparkSession, str], G.PreparedGraph]:
    """The graph stored for sampling, once a session: loading is no part of a sampler's run."""

    def get(s: SparkSession, d: str) -> G.PreparedGraph:
        key = (s.sparkContext.applicationId, name, side, d)
        if key not in _prepared:
            _prepared[key] = G.prepare(T.GRAPHS[name](s, d).on(side))
        return _prepared[key]

    return get


def _exact() -> None:
    for n in ALL:
        g, e = graph(n), Q.edges(n)
        add(f"graph_{n}_edges", lambda s, d, g=g: g(s, d).edges, f"{e} SELECT l, r FROM e")
        add(f"graph_{n}_profile", lambda s, d, g=g: G.profile(g(s, d)), f"{e} {Q.PROFILE}")
        add(f"graph_{n}_side_choice", lambda s, d, g=g: G.sum_sq_degrees(g(s, d)).select("s2_l", "s2_r", F.when(F.col("s2_l") <= F.col("s2_r"), "l").otherwise("r").alias("side")), f"{e} {Q.SIDE}")
        for side in "lr":
            add(f"graph_{n}_degrees_{side}", lambda s, d, g=g, side=side: G.degree_histogram(g(s, d), side), f"{e} SELECT d, count(*) AS n_vertices FROM (SELECT {side}, count(*) AS d FROM e GROUP BY {side}) GROUP BY d")
        add(f"exact_p3_{n}", lambda s, d, g=g: big(exact.three_paths(g(s, d))), f"{e} {Q.P3}")
        add(f"exact_butterflies_pairs_{n}", lambda s, d, g=g: big(exact.butterflies(g(s, d))), f"{e} {Q.BF}")
        add(f"exact_bfcc_{n}", lambda s, d, g=g: exact.butterfly_coefficient(g(s, d)).select("kind", digits("value").alias("value")), f"{e} {Q.BFCC}")
        for c in "lr":
            add(f"exact_p4_{c}_{n}", lambda s, d, n=n, c=c: big(exact.four_paths(graph(n, "l" if c == "r" else "r")(s, d), exact.butterflies(graph(n)(s, d)))), f"{Q.edges(n, 'l' if c == 'r' else 'r')} {Q.P4_WALKS}")
        add(f"top_pairs_{n}", lambda s, d, g=g: community.top_pairs(g(s, d), 10), f"{e} SELECT u, v, xi, xi*(xi-1)//2 AS bf FROM ({Q.PAIRS}) ORDER BY bf DESC, u, v LIMIT 10")
    for n in ("purchase", "supply", "basket", "cust_supp", "user_prop", "user_type", "conv_token", "page_link", "vec_dim", "doc_longtoken"):
        add(f"exact_butterflies_priority_{n}", lambda s, d, g=graph(n): big(exact.butterflies_priority(g(s, d))), f"{Q.edges(n)} {Q.BF}")
    for n in ("user_prop", "conv_token", "page_link", "supply", "vec_dim", "purchase"):
        g, e = graph(n), Q.edges(n)
        add(f"exact_p4_pairs_{n}", lambda s, d, g=g: big(exact.four_paths_pairs(g(s, d))), f"{e} {Q.P4_WALKS}")
        add(f"butterflies_per_vertex_{n}", lambda s, d, g=g: exact.butterflies_per_vertex(g(s, d)), f"{e} {Q.BF_VERTEX}")
        add(f"butterflies_per_edge_{n}", lambda s, d, g=g: exact.butterflies_per_edge(g(s, d)), f"{e} {Q.BF_EDGE}")
    for n, side in TRIPLES:
        g, e = graph(n, side), Q.edges(n, side)
        add(f"exact_bitriangles_algebraic_{n}", lambda s, d, g=g: big(exact.bitriangles(g(s, d))), f"{e} {Q.BT}")
        add(f"exact_btcc_{n}", lambda s, d, g=g: exact.bitriangle_coefficient(g(s, d)).select("kind", digits("value").alias("value")), f"{e} {Q.BTCC}")
    for n, side in (("user_type", "r"), ("page_link", "l"), ("vec_dim", "r"), ("user_prop", "r")):
        g, e = graph(n, side), Q.edges(n, side)
        add(f"exact_bitriangles_join_{n}", lambda s, d, g=g: big(exact.bitriangles_join(g(s, d))), f"{e} {Q.BT}")
    for n, side in (("user_type", "r"), ("page_link", "l"), ("vec_dim", "r")):
        g, e = graph(n, side), Q.edges(n, side)
        add(f"bitriangles_per_vertex_{n}", lambda s, d, g=g: exact.bitriangles_per_vertex(g(s, d)).withColumn("bt", F.col("bt").cast("long")), f"{e} {Q.BT_VERTEX}")
        add(f"bitriangles_per_edge_total_{n}", lambda s, d, g=g: exact.bitriangles_per_edge(g(s, d)).agg((F.sum("bt") / 6).cast("long").alias("total")), f"{e} {Q.BT}")
    for n, side in (("user_prop", "r"), ("conv_token", "l"), ("supply", "l")):
        g, e = graph(n, side), Q.edges(n, side)
        for k in (1, 2, 3):
            add(f"bitriangles_through_{k}_{n}", lambda s, d, g=g, k=k: big(exact.bitriangles_through(h := g(s, d), B.first_ids(h, "l", k))), f"{e} {Q.bt_through(k)}") if n == "user_prop" else None
        for a, b in ((1, 0), (2, 0), (3, 0), (1, 1), (2, 1), (2, 2), (0, 2)):
            add(f"butterflies_through_{a}_{b}_{n}", lambda s, d, g=g, a=a, b=b: big(exact.butterflies_through(h := g(s, d), B.first_ids(h, "l", a), B.first_ids(h, "r", b))), f"{e} {Q.bf_through(a, b)}")
    add("bitriangles_through_2_1_page_link", lambda s, d: big(exact.bitriangles_through(h := graph("page_link")(s, d), B.first_ids(h, "l", 2), B.first_ids(h, "r", 1))), f"{Q.edges('page_link')} {Q.bt_through_mixed(2, 1)}")
    add("enumerate_butterflies_page_link", lambda s, d: exact.enumerate_butterflies(graph("page_link")(s, d)).agg(F.count("*").alias("total")), f"{Q.edges('page_link')} {Q.BF}")
    add("enumerate_bitriangles_page_link", lambda s, d: exact.enumerate_bitriangles(graph("page_link")(s, d)).agg(F.count("*").alias("total")), f"{Q.edges('page_link')} {Q.BT}")
    add("naive_coefficient_page_link", lambda s, d: exact.naive_coefficient(graph("page_link")(s, d)).select(F.lit("butterfly").alias("kind"), digits("value").alias("value")), f"{Q.edges('page_link')} {Q.BFCC}")


def _sampling() -> None:
    pick = lambda df: df.select("rep", "draw", "u", "v", F.col("xi").cast("long").alias("xi"), F.col("local").cast("long").alias("local"), digits("est").alias("est"))
    three = lambda df: df.select("rep", "draw", "u", "v", "w", F.col("local").cast("long").alias("local"), digits("est").alias("est"))
    total = lambda df: S.median_of_means(df).select(digits("estimate").alias("estimate"))
    for n, side in SAMPLED:
        g, e, tag = loaded(n, side), Q.edges(n, side), f"{n}_{side}"
        run = lambda m, g=g: lambda s, d: S.METHODS[m](g(s, d), DRAWS, RUNS)
        add(f"draws_degree_pair_{tag}", lambda s, d, q=run("degree_pair"): pick(q(s, d)), Q.pair_draws(e, "degree", DRAWS, RUNS, rows=True))
        add(f"draws_uniform_pair_{tag}", lambda s, d, q=run("uniform_pair"): pick(q(s, d)), Q.pair_draws(e, "uniform", DRAWS, RUNS, rows=True))
        add(f"est_degree_pair_bf_{tag}", lambda s, d, q=run("degree_pair"): total(q(s, d)), Q.pair_draws(e, "degree", DRAWS, RUNS))
        add(f"est_uniform_pair_bf_{tag}", lambda s, d, q=run("uniform_pair"): total(q(s, d)), Q.pair_draws(e, "uniform", DRAWS, RUNS))
        add(f"est_degree_pair_p4_{tag}", lambda s, d, q=run("degree_pair_four_paths"): total(q(s, d)), Q.pair_draws(e, "degree", DRAWS, RUNS, value="p4"))
        add(f"est_uniform_pair_p4_{tag}", lambda s, d, q=run("uniform_pair_four_paths"): total(q(s, d)), Q.pair_draws(e, "uniform", DRAWS, RUNS, value="p4"))
        add(f"est_degree_triple_bt_{tag}", lambda s, d, q=run("degree_triple"): total(q(s, d)), Q.triple_draws(e, "degree", DRAWS, RUNS))
        add(f"est_edge_p3_{tag}", lambda s, d, q=run("edge_three_paths"): total(q(s, d)), Q.edge_paths(e, DRAWS, RUNS))
    for n, side in (("user_prop", "r"), ("conv_token", "l"), ("purchase", "l")):
        g, e, tag = loaded(n, side), Q.edges(n, side), f"{n}_{side}"
        run = lambda m, t=DRAWS, g=g: lambda s, d: S.METHODS[m](g(s, d), t, RUNS)
        add(f"draws_degree_triple_{tag}", lambda s, d, q=run("degree_triple"): three(q(s, d)), Q.triple_draws(e, "degree", DRAWS, RUNS, rows=True))
        add(f"est_uniform_triple_bt_{tag}", lambda s, d, q=run("uniform_triple"): total(q(s, d)), Q.triple_draws(e, "uniform", DRAWS, RUNS))
        add(f"est_vertex_bf_{tag}", lambda s, d, q=run("vertex"): total(q(s, d)), Q.vertex_bf(e, DRAWS, RUNS))
        add(f"est_edge_bf_{tag}", lambda s, d, q=run("edge"): total(q(s, d)), Q.edge_bf(e, DRAWS, RUNS))
        add(f"est_edge_probe_bf_{tag}", lambda s, d, q=run("edge_probe"): total(q(s, d)))
        add(f"est_wedge_bf_{tag}", lambda s, d, q=run("wedge"): total(q(s, d)), Q.wedge_bf(e, DRAWS, RUNS))
        add(f"error_curve_{tag}", lambda s, d, q=run("degree_pair"), g=g: measures.error_curve(q(s, d), float(exact.butterflies(g(s, d)).first()["total"]), [100, 500, 1000, 2000]).select("t", digits("median_error").alias("median_error")), Q.error_curve(e, DRAWS, RUNS))
        add(f"neighbour_degree_sums_{tag}", lambda s, d, g=g: B.neighbour_degree_sums(g(s, d)), f"{e} {Q.NEIGHBOUR_SUMS}")
        add(f"est_bfcc_{tag}", lambda s, d, g=g: coefficients.butterfly_coefficient(g(s, d), DRAWS, RUNS).select("kind", "method", digits("value").alias("value")), Q.est_bfcc(e, DRAWS, RUNS))
        add(f"est_btcc_{tag}", lambda s, d, g=g: coefficients.bitriangle_coefficient(g(s, d), DRAWS, RUNS).select("kind", "method", digits("value").alias("value")), Q.est_btcc(e, DRAWS, RUNS))
        add(f"p4_control_variate_{tag}", lambda s, d, g=g: coefficients.four_paths_via_butterflies(g(s, d), DRAWS, RUNS).select(digits("estimate").alias("estimate")), Q.control_variate(e, DRAWS, RUNS))
        add(f"edge_ends_{tag}", lambda s, d, g=g: S.edge_ends(h := g(s, d), h.edges.select(F.col("l").alias("u"), "r")), f"{e} {Q.EDGE_ENDS}")
        add(f"run_errors_{tag}", lambda s, d, g=g: experiments.run_errors(h := g(s, d), ("degree_pair", "uniform_pair"), exact.butterflies(h), 100).select("method", "t", *[digits(x).alias(x) for x in ("error", "relative_variance", "entries")]), Q.run_errors(e, 100, experiments.RUNS))
    for m in ("vertex", "edge", "wedge", "uniform_pair", "degree_pair"):
        add(f"bfcc_baseline_{m}_user_prop", lambda s, d, m=m: coefficients.butterfly_coefficient(loaded("user_prop")(s, d), 500, RUNS, m).select("kind", "method", digits("value").alias("value")), Q.est_bfcc(Q.edges("user_prop"), 500, RUNS, m))
    for m in ("vertex_bitriangles", "edge_bitriangles", "wedge_bitriangles", "uniform_triple", "degree_triple"):
        add(f"est_{m}_user_prop", lambda s, d, m=m: total(S.METHODS[m](loaded("user_prop", "r")(s, d), 200, RUNS)), Q.bt_baseline(Q.edges("user_prop", "r"), m, 200, RUNS))
        add(f"btcc_baseline_{m}_user_prop", lambda s, d, m=m: coefficients.bitriangle_coefficient(loaded("user_prop", "r")(s, d), 200, RUNS, method=m).select("kind", "method", digits("value").alias("value")), Q.btcc_baseline(Q.edges("user_prop", "r"), m, 200, RUNS))
    add("overlap_arrays_match_supply", lambda s, d: B.overlap_forms(graph("supply")(s, d)), f"{Q.edges('supply')} SELECT count(*) AS pairs, CAST(0 AS BIGINT) AS different FROM ({Q.PAIRS})")


def _theory() -> None:
    for n, side in (("purchase", "l"), ("supply", "l"), ("user_prop", "l"), ("user_prop", "r"), ("conv_token", "l"), ("doc_longtoken", "l")):
        g, e = graph(n, side), Q.edges(n, side)
        cols = ("bf", "var_uniform", "bound_uniform", "var_degree", "bound_degree", "t1", "t2")
        add(f"variance_pairs_{n}_{side}", lambda s, d, g=g: theory.variance_pairs(g(s, d)).select(*[digits(c).alias(c) for c in cols]), f"{e} {Q.VARIANCE}")
        add(f"predicted_ratios_{n}_{side}", lambda s, d, g=g: theory.predicted_ratios(g(s, d)).select(*[digits(c).alias(c) for c in ("edge_to_pair", "uniform_to_pair", "uniform_to_triple")]), f"{e} {Q.PREDICTED}")
        add(f"expected_work_{n}_{side}", lambda s, d, g=g: theory.expected_work(g(s, d)).select(*[digits(c).alias(c) for c in ("uniform_pair", "degree_pair", "edge")]), f"{e} {Q.WORK}")
        add(f"measured_ratios_{n}_{side}", lambda s, d, g=g: theory.measured_ratios(g(s, d)).select(digits("edge_to_pair").alias("edge_to_pair"), digits("uniform_to_pair").alias("uniform_to_pair")), f"{e}, {Q.MEASURED}")
    for n, side in (("user_prop", "r"), ("user_type", "r"), ("vec_dim", "r")):
        add(f"variance_triples_{n}", lambda s, d, g=graph(n, side): theory.variance_triples(g(s, d)).select(*[digits(c).alias(c) for c in ("bt", "var_uniform", "bound_uniform", "var_degree", "bound_degree", "t3", "t4")]), f"{Q.edges(n, side)} {Q.VARIANCE3}")
        add(f"measured_triple_ratio_{n}", lambda s, d, g=graph(n, side): theory.measured_triple_ratio(g(s, d)).select(digits("uniform_to_triple").alias("uniform_to_triple")), f"{Q.edges(n, side)} {Q.MEASURED3}")
    add("zeta_bounds", lambda s, d: theory.zeta_frame(s, [0.5, 1.0, 1.5, 2.5], 1000).select("x", digits("zeta").alias("zeta"), (F.col("lower") <= F.col("zeta")).alias("above"), (F.col("zeta") <= F.col("upper")).alias("below")), Q.ZETA)
    add("zeta_limits", lambda s, d: theory.zeta_limits(s, [-1.0, -0.5, 0.0, 0.5, 1.0, 1.5, 2.5], 1000).select("x", digits("zeta").alias("zeta"), (F.col("lower") <= F.col("zeta")).alias("above"), (F.col("zeta") <= F.col("upper")).alias("below")), Q.zeta((-1.0, -0.5, 0.0, 0.5, 1.0, 1.5, 2.5)))
    add("run_planned_user_prop", lambda s, d: theory.run_planned(loaded("user_prop")(s, d), "degree_pair", 0.1))
    add("power_law_doc_token_r", lambda s, d: G.fit_power_law(graph("doc_token")(s, d), "r").select(digits("alpha").alias("alpha"), digits("beta").alias("beta"), "largest"), f"{Q.edges('doc_token')} {Q.POWER}")
    add("coverage_user_prop", lambda s, d: B.coverage_of(graph("user_prop")(s, d), 2000, 20, 0.1))
    add("pilot_plan_user_prop", lambda s, d: B.plan_of(graph("user_prop")(s, d), 0.05))
    add("work_per_draw_purchase", lambda s, d: measures.work(S.degree_pair_draws(loaded("purchase")(s, d), DRAWS, 1)).select(digits("entries_per_draw").alias("entries_per_draw"), digits("variance").alias("variance")), Q.work_per_draw(Q.edges("purchase"), DRAWS, 1))
    for p in (0.05, 0.1, 0.2, 0.4, 0.8):
        for n in ("supply", "doc_longtoken"):
            add(f"density_{int(p * 100)}_{n}", lambda s, d, p=p, n=n: B.density(graph(n)(s, d), p), f"{Q.edges(n)} {Q.thin(p)}")
    for beta in (0.5, 1.0, 1.5):
        add(f"synthetic_powerlaw_{int(beta * 10)}", lambda s, d, b=beta: theory.predicted_ratios(generate.powerlaw_bipartite(s, 5.0, b, 40, 997)).select(*[digits(c).alias(c) for c in ("edge_to_pair", "uniform_to_pair", "uniform_to_triple")]))
    for m in (1000, 4000, 16000):
        add(f"scalability_{m}", lambda s, d, m=m: B.scaled(s, m))


def _groups() -> None:
    nation = lambda s, d, c: B.purchase_by(s, d, c)
    for col in ("c_nationkey", "c_mktsegment"):
        short = col[2:]
        add(f"cluster_bfcc_{short}", lambda s, d, c=col: exact.butterfly_coefficient(nation(s, d, c)).select("g", digits("value").alias("value")), Q.cluster(col, "bfcc"))
        add(f"graphlets_by_{short}", lambda s, d, c=col: exact.graphlets(nation(s, d, c)).select("g", *[F.col(x).cast("long").alias(x) for x in features.FEATURES]), Q.cluster(col, "graphlets"))
    for m in ("degree_pair", "uniform_pair", "degree_triple", "uniform_triple", "degree_pair_four_paths", "edge_three_paths", "edge", "vertex"):
        add(f"est_by_segment_{m}", lambda s, d, m=m: S.estimate(nation(s, d, "c_mktsegment"), m, 300, 3, "l").select("g", "method", digits("estimate").alias("estimate")), Q.by_segment(m, 300, 3))
    add("cluster_bfcc_sampled_segment", lambda s, d: coefficients.butterfly_coefficient(nation(s, d, "c_mktsegment"), 300, 3).select("g", "kind", "method", digits("value").alias("value")))
    add("cluster_btcc_sampled_day", lambda s, d: B.rank_agreement_btcc(B.keyed(T.user_prop(s, d, by_day=True))))
    add("cluster_btcc_day", lambda s, d: exact.bitriangle_coefficient(B.keyed(T.user_prop(s, d, by_day=True))).select("g", digits("value").alias("value")), Q.BTCC_DAY)
    add("graphlets_by_lang_source", lambda s, d: exact.graphlets(B.lang_source(s, d)).select("g", *[F.col(x).cast("long").alias(x) for x in features.FEATURES]), Q.LANG_SOURCE)
    add("graphlets_approx_by_nation", lambda s, d: features.graphlet_features(nation(s, d, "c_nationkey"), "approx", 200).select("g", *[digits(x).alias(x) for x in features.FEATURES]))
    add("graphlet_kernel_segment", lambda s, d: features.graphlet_kernel(exact.graphlets(nation(s, d, "c_mktsegment")), "g").select("a", "b", F.round("k", 4).alias("k")))
    add("graph_classification", lambda s, d: B.classification(s, d))
    add("cluster_rank_agreement", lambda s, d: B.rank_agreement(nation(s, d, "c_nationkey")))
    add("label_propagation_page_link", lambda s, d: community.label_propagation(graph("page_link")(s, d), 3))
    add("alpha_beta_core_basket", lambda s, d: community.alpha_beta_core(graph("basket")(s, d), 2, 20).edges.agg(F.count("*").alias("m")))
    add("wing_page_link", lambda s, d: community.wing(graph("page_link")(s, d), 2).edges)
    add("modularity_purchase_nation", lambda s, d: B.modularity_of_nations(s, d))
    add("cluster_counts_pandas", lambda s, d: udfs.cluster_counts(nation(s, d, "c_mktsegment"), "g").select("g", "bf", "p3"), Q.cluster("c_mktsegment", "counts"))


def _workloads() -> None:
    six = lambda df: df.select("method", *[digits(c).alias(c) for c in ("estimate", "error", "relative_variance", "entries")])
    for n in ("user_prop", "conv_token"):
        add(f"workload_butterflies_{n}", lambda s, d, n=n: six(B.compare_methods(g := loaded(n)(s, d), list(experiments.BUTTERFLIES), exact.butterflies(g), 1000, RUNS)))
    add("workload_bitriangles_user_prop", lambda s, d: six(B.compare_methods(g := loaded("user_prop", "r")(s, d), list(experiments.BITRIANGLES), exact.bitriangles(g), 100, RUNS)))
    for n in ("purchase", "supply", "conv_token"):
        add(f"workload_side_{n}", lambda s, d, n=n: B.compare_sides(graph(n)(s, d)).select("side", "chosen", "s2", *[digits(c).alias(c) for c in ("relative_variance", "entries", "cost")]), Q.sides(n))

    # error and cost against time; seconds can't be checked by SQL
    for n in ("purchase", "supply", "user_prop", "conv_token", "doc_longtoken"):
        add(f"experiment_error_time_{n}", lambda s, d, n=n: experiments.error_time(loaded(n)(s, d), experiments.BUTTERFLIES[:3], exact.butterflies, (20, 160)))
        add(f"experiment_against_exact_{n}", lambda s, d, n=n: experiments.against_exact(T.GRAPHS[n](s, d), "degree_pair", exact.butterflies_priority, 0.05))
    add("experiment_error_time_baselines_conv_token", lambda s, d: experiments.error_time(loaded("conv_token")(s, d), ("vertex", "wedge"), exact.butterflies, (20, 80)))
    for n, side in (("user_prop", "r"), ("conv_token", "l"), ("supply", "l")):
        add(f"experiment_bitriangles_{n}", lambda s, d, n=n, side=side: experiments.error_time(loaded(n, side)(s, d), experiments.BITRIANGLES[:2], exact.bitriangles, (20, 80), 9))
        add(f"experiment_bitriangles_against_exact_{n}", lambda s, d, n=n, side=side: experiments.against_exact(graph(n, side)(s, d), "degree_triple", exact.bitriangles, 0.1, 9))
    add("experiment_bitriangle_baselines_user_prop", lambda s, d: experiments.error_time(loaded("user_prop", "r")(s, d), experiments.BITRIANGLES[2:], exact.bitriangles, (20,), 5))
    for n in ("supply", "doc_longtoken"):
        add(f"experiment_density_{n}", lambda s, d, n=n: experiments.density_times(loaded(n)(s, d), ("degree_pair", "uniform_pair", "edge"), (0.2, 0.8), 0.15, 5))
    for n in ("user_prop", "conv_token"):
        add(f"experiment_bfcc_{n}", lambda s, d, n=n: experiments.coefficient_curve(graph(n)(s, d), "butterfly", ("degree_pair", "uniform_pair", "edge"), (50, 400), 5))
        add(f"experiment_btcc_{n}", lambda s, d, n=n: experiments.coefficient_curve(graph(n, "r" if n == "user_prop" else "l")(s, d), "bitriangle", ("degree_triple", "uniform_triple"), (50, 400), 5))
    add("experiment_single_draw_purchase", lambda s, d: experiments.single_draw(g := loaded("purchase")(s, d), ("degree_pair", "uniform_pair", "edge"), exact.butterflies(g)))
    grow = [(4000, 4000, m) for m in (8_000, 64_000)]
    add("experiment_scalability_butterflies", lambda s, d: experiments.synthetic_times(s, grow, ("degree_pair", "uniform_pair", "edge"), exact.butterflies, c=5, eps=0.1))
    add("experiment_scalability_bitriangles", lambda s, d: experiments.synthetic_times(s, [(300, 300, m) for m in (3_000, 9_000)], ("degree_triple", "uniform_triple"), exact.bitriangles, c=5, eps=0.1))
    add("experiment_vertex_number", lambda s, d: experiments.synthetic_times(s, [(n, n, 64_000) for n in (1_000, 16_000)], ("degree_pair", "uniform_pair"), exact.butterflies, c=5, eps=0.1))
    add("experiment_classification", lambda s, d: experiments.classification_times(B.families(s, d)))
    add("experiment_cluster_quality_user_prop", lambda s, d: experiments.cluster_quality(g := loaded("user_prop", "r")(s, d), experiments.clusterers(g)))
    add("experiment_library_call_conv_token", lambda s, d: experiments.library_call(graph("conv_token")(s, d)))


def queries() -> dict[str, Query]:
    if not _queries:
        _exact()
        _sampling()
        _theory()
        _groups()
        _workloads()
        from bicount.plans import more, support

        support.register(add, graph)
        more.register(add, graph)
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    queries()
    return dict(_sql)
