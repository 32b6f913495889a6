import pytest

from bicount.operators import blocks, exact, graph, sampling
from test_findings_r02 import lattice, no_pairs, small_blocks  # noqa: F401


@pytest.mark.parametrize("side", "lr")
def test_butterflies_per_edge_shuffle_no_pairs(spark, monkeypatch, small_blocks, side):  # noqa: F811
    g = lattice(spark).on(side)
    want = {(r["l"], r["r"]): r["bf"] for r in exact.butterflies_per_edge(g).collect()}  # by one plan
    no_pairs(monkeypatch)
    for name, size in (("FEW", 0), ("WIDE_EDGES", 250)):
        monkeypatch.setattr(exact if name == "FEW" else blocks, name, size, raising=False)
    rows = exact.butterflies_per_edge(g).collect()
    assert len(rows) == len(want) and {(r["l"], r["r"]): r["bf"] for r in rows} == want
    assert sum(want.values()) == 4 * exact.butterflies(g).first()["total"] > 0 and min(want.values()) == 0


@pytest.mark.parametrize("side, width, listed", [("l", 8, 0), ("r", 8, 1 << 20)])
def test_bitriangles_shuffle_no_pairs(spark, monkeypatch, small_blocks, side, width, listed):  # noqa: F811
    g = exact.stored(lattice(spark).on(side))
    want, bf = exact.bitriangles_join(g).first()["total"], exact.butterflies_priority(g).first()["total"]
    paths = exact.four_paths_pairs(g).first()["total"]
    no_pairs(monkeypatch)
    monkeypatch.setattr(exact, "overlap_cube", None)  # it deals a copy of every block to every triple
    monkeypatch.setattr(exact, "BLOCK", width)
    for name, size in (("WIDE_EDGES", 250), ("TILE_BYTES", 400), ("LISTED", listed)):
        monkeypatch.setattr(blocks, name, size, raising=False)
    assert exact.bitriangles(g).first()["total"] == want > 0
    assert exact._bitriangles_and_butterflies(g)[1].first()["total"] == bf
    assert exact.bitriangle_coefficient(g).first()["value"] == pytest.approx(3 * int(want) / int(paths))
