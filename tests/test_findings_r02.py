import pytest

from bicount.operators import blocks, exact, features, graph, measures, sampling


def grid(spark, n_l, n_r, width):
    """Left vertex i meets the right vertices i, i + 1, ... modulo n_r."""
    rows = spark.range(n_l).selectExpr("id AS l", f"explode(transform(sequence(0, {width - 1}), k -> (id + k) % {n_r})) AS r")
    return graph.build_graph(rows, "l", "r")


def test_uniform_scales_pass_32_bits(spark):
    n = 50_001
    g = graph.prepare(grid(spark, n, 4, 4))  # complete: every draw counts the same
    assert sampling.median_of_means(sampling.uniform_pair_draws(g, 5, 1)).first()["estimate"] == pytest.approx(6 * n * (n - 1) / 2)
    assert sampling.median_of_means(sampling.uniform_triple_draws(g, 5, 1)).first()["estimate"] == pytest.approx(24 * n * (n - 1) * (n - 2) / 6)


def test_classification_after_a_timed_run(spark):
    measures.timed(lambda: spark.range(3), 60.0)
    rows = [(f"{f}{i}", f, *[float((i * 7 + 3 * j) % 11 + 1) * 10.0 ** (k * j) for j in range(4)]) for k, f in enumerate("abc") for i in range(20)]
    table = spark.createDataFrame(rows, "g string, family string, " + ", ".join(f"{x} double" for x in features.FEATURES))
    assert {r["classifier"] for r in features.classify(table, "family").collect()} == {"margin", "trees"}


def star(spark, leaves):
    """One right vertex joins all left vertices, which come in pairs with two further neighbours each."""
    rows = spark.range(leaves).selectExpr("id AS l", "explode(array(-1L, id div 2, (id div 2 + 7) % 50)) AS r")
    return graph.build_graph(rows, "l", "r")


def test_bitriangles_per_vertex_store_no_wedges_of_hubs(spark, monkeypatch):
    stored, keep = [], sampling.stash
    monkeypatch.setattr(sampling, "stash", lambda df, label: stored.append((kept := keep(df, label)).count()) or kept)
    found = {r["id"]: int(r["bt"]) for r in exact.bitriangles_per_vertex(star(spark, 200)).collect()}
    assert max(stored) < 5_000  # the hub alone has 39,800 ordered wedges
    assert sum(found.values()) == 3 * int(exact.bitriangles_join(star(spark, 200)).first()["total"])


def test_bitriangles_in_several_blocks(spark, monkeypatch):
    monkeypatch.setattr(exact, "BLOCK", 8)
    g = grid(spark, 40, 13, 5)
    assert exact.bitriangles(g).first()["total"] == exact.bitriangles_join(g).first()["total"] > 0


def test_totals_pair_the_side_with_fewer_pairs(spark):
    g = star(spark, 200)
    assert exact.fewer_wedges(g).edges.agg({"l": "min"}).first()[0] == -1  # the hub is on the left
    assert exact.butterflies(g).first()["total"] == exact.butterflies_priority(g).first()["total"]


def test_cluster_counts_hold_edges_only(spark):
    rows = spark.range(30_000).selectExpr("'a' AS g", "id AS l", "id div 2 AS r")  # a dense table would take 3.6 GB
    g = graph.BipartiteGraph(rows.unionByName(rows.selectExpr("g", "l", "(r + 1) % 15000 AS r")).distinct(), ("g",))
    from bicount.functions import udfs

    assert tuple(udfs.cluster_counts(g, "g").first()) == ("a", 15_000, int(exact.three_paths(g).first()["total"]))


def test_butterflies_per_edge_from_the_cheaper_side(spark, monkeypatch):
    sides, pairs = [], exact.pair_overlaps
    monkeypatch.setattr(exact, "pair_overlaps", lambda g: sides.append(g.edges.agg({"l": "min"}).first()[0]) or pairs(g))
    got = exact.butterflies_per_edge(star(spark, 60)).collect()
    assert sides == [-1] and min(r["r"] for r in got) == -1  # paired from the hub's side, returned as asked
    assert sum(r["bf"] for r in got) == 4 * int(exact.butterflies(star(spark, 60)).first()["total"])


def lattice(spark, n_l=60):
    """Left vertices of unequal degrees over few and over lone right vertices; ids far apart, some negative."""
    rows = spark.range(n_l).selectExpr("id", "explode(sequence(0, id % 17)) AS k").selectExpr("id * 1000003 - 7 AS l", "(id * 5 + k * (1 + id % 3)) % 23 * 999999999989 AS r")
    return graph.build_graph(rows.unionByName(rows.selectExpr("l", "l + 1 AS r")), "l", "r")


@pytest.fixture
def small_blocks(monkeypatch):
    for name, size in (("BUCKET_EDGES", 150), ("BLOCK_EDGES", 250), ("CHUNK", 64)):
        monkeypatch.setattr(blocks, name, size)


def no_pairs(monkeypatch):
    def refuse(*_):
        raise AssertionError("pairs pass through a shuffle")

    for place, name in ((exact, "pair_overlaps"), (sampling, "pair_overlap")):
        monkeypatch.setattr(place, name, refuse)


@pytest.mark.parametrize("side", "lr")
def test_butterfly_totals_shuffle_no_pairs(spark, monkeypatch, small_blocks, side):
    g = lattice(spark).on(side)
    want = exact.butterflies_priority(g).first()["total"]
    no_pairs(monkeypatch)
    assert exact.butterflies(g).first()["total"] == want > 0


@pytest.mark.parametrize("side", "lr")
def test_butterflies_per_vertex_shuffle_no_pairs(spark, monkeypatch, small_blocks, side):
    g = lattice(spark)
    h = g.on(side)
    pairs = graph.both_ways(graph.pair_overlaps(h)).selectExpr("u AS id", "xi * (xi - 1) div 2 AS bf").groupBy("id").sum("bf")
    want = {r[0]: 0 for r in h.edges.select("l").distinct().collect()} | {r[0]: r[1] for r in pairs.collect()}
    no_pairs(monkeypatch)
    for turned, name in ((g, side), (g.flip(), "lr".replace(side, ""))):
        got = exact.butterflies_per_vertex(turned, name).collect()
        assert len(got) == len(want) and {r["id"]: r["bf"] for r in got} == want


def test_butterflies_of_edges_shuffle_no_pairs(spark, monkeypatch, small_blocks):
    g = exact.stored(lattice(spark))
    want = {(r["l"], r["r"]): r["bf"] for r in exact.butterflies_per_edge(g).collect() if r["l"] % 3 == 0}
    no_pairs(monkeypatch)
    asked = g.edges.where("l % 3 = 0").selectExpr("l AS u", "r")
    ends = {(r["u"], r["r"]): (r["from_u"], r["from_r"]) for r in sampling.edge_ends(g, asked).collect()}
    assert {a <= b for a, b in ends.values()} == {True, False}
    for turn in (False, True):
        h, e = (g.flip(), asked.selectExpr("r AS u", "u AS r")) if turn else (g, asked)
        got = {(r["u"], r["r"])[:: -1 if turn else 1]: (r["local"], r["work"]) for r in sampling.edge_butterflies(h, e).collect()}
        assert {k: v[0] for k, v in got.items()} == want and all(v[1] == min(ends[k]) for k, v in got.items())


@pytest.mark.parametrize("side", "lr")
def test_vertex_draws_shuffle_no_pairs(spark, monkeypatch, small_blocks, side):
    g = graph.prepare(lattice(spark).on(side))
    drawn = lambda: sorted((r["draw"], r["u"], r["local"], r["work"]) for r in sampling.vertex_butterfly_draws(g, 15, 1).collect())
    near = sampling._two_hop(g, g.edges.selectExpr("l AS u")).groupBy("u").agg(sampling.F.expr("sum(xi * (xi - 1) div 2)").alias("bf"), sampling.F.sum("xi").alias("work"))
    hops = {r["u"]: (r["bf"], r["work"]) for r in near.collect()}
    monkeypatch.setattr(sampling, "_two_hop", None)
    got = drawn()
    assert len(got) == 15 and all((local, work) == hops.get(u, (0, 0)) for _, u, local, work in got)
    monkeypatch.setattr(sampling, "binom2", lambda d: sampling.F.col(d) * (0 if side == "l" else 10**9))  # the other way
    assert drawn() == got
