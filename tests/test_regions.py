"""Contraction by blocks against the one-machine method, and the array steps of that against a search of everything."""

import numpy as np
import pytest

from meshground.operators import regions, serial
from meshground.operators.detect import RunStats, detect
from meshground.plans import workloads
from meshground.sources import tables


def rows(v):
    return {tuple(r) for r in v.select("vid", "status", "keep", "gateway").collect()}


def some_mesh(spark, share, full, side=30, seed=3):
    rng = np.random.default_rng(seed)
    cells = [(x, y, bool(rng.random() < share)) for x in range(side) for y in range(side) if rng.random() < full]
    return tables.settled(tables.mesh_of(spark.createDataFrame(cells, "x long, y long, g boolean"), tables.WIDE))


@pytest.mark.parametrize("share,full", [(0.05, 0.34), (0.02, 0.6), (0.3, 0.9)])
def test_blocks_of_any_size_agree(spark, monkeypatch, share, full):
    m = some_mesh(spark, share, full)
    want, sizes = rows(detect(m, method="serial")), set()
    for block in (1 << 17, 7):
        monkeypatch.setattr(regions, "VERTICES", block)
        s = RunStats()
        assert rows(detect(m, stats=s)) == want
        sizes.add(s.notes["contracted_edges"])
    assert len(sizes) == 1


def test_graph_without_elements(spark, monkeypatch):
    rng = np.random.default_rng(4)
    e = spark.createDataFrame([(int(a), int(b)) for a, b in rng.integers(0, 120, (130, 2)) * 7], "u long, v long")
    m = tables.settled(tables._graph(e, spark.createDataFrame([(int(x) * 7,) for x in rng.integers(0, 120, 6)], "vid long")))
    monkeypatch.setattr(regions, "VERTICES", 9)
    assert rows(detect(m)) == rows(detect(m, method="serial"))


def test_contraction_moves_few_bytes(spark, monkeypatch):
    monkeypatch.setattr(regions, "VERTICES", 1 << 13)
    mesh = some_mesh(spark, 0.3, 0.34, 250)
    r = dict(zip([c.split()[0] for c in workloads.ROW.split(", ")], workloads.measured(spark, "t", "p", 1, mesh, parts=1), strict=True))
    assert r["shuffle_bytes"] < 60 * r["vertices"] and r["potential"] and r["removed"]


def test_array_steps_against_search():
    rng = np.random.default_rng(1)
    for k in range(800):
        n = int(rng.integers(1, 26))
        a, b = rng.integers(0, n, (2, int(rng.integers(0, int(n * 1.6) + 1))))
        g = np.sort(rng.choice(n, min(n, int(rng.integers(0, n // 2 + 2 if k % 2 else 3))), replace=False))
        for got, want in zip(serial.placed_verdicts(n, a, b, g), serial._searched(n, a, b, g), strict=True):
            assert np.array_equal(got, want)


def test_search_walks_little_of_a_grounded_mesh(monkeypatch):
    side, walked = 60, []
    search = serial._searched
    monkeypatch.setattr(serial, "_searched", lambda n, *rest: walked.append(n) or search(n, *rest))
    at = np.arange(side * side).reshape(side, side)
    u, v = np.concatenate([at[:, :-1].ravel(), at[:-1].ravel()]), np.concatenate([at[:, 1:].ravel(), at[1:].ravel()])
    ground = np.sort(np.random.default_rng(2).choice(side * side, side * side // 2, replace=False))
    code, _ = serial.block_verdicts(at.ravel(), u, v, ground)
    assert (code == 2).all() and sum(walked) < side * side // 20
