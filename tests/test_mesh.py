"""Hand meshes with literal verdicts, random meshes against three exact forms, and the workloads."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from meshground.operators import baselines, blocks, mesh, partition
from meshground.operators import components as comp
from meshground.operators.detect import RunStats, detect
from meshground.operators.serial import block_verdicts, csr, queue_labels
from meshground.sources import tables

at = lambda x, y: y * 1000 + x


def built(spark, cells, ground):
    df = spark.createDataFrame([(x, y, False) for x, y in cells], "x long, y long, g boolean")
    m = tables.mesh_of(df)
    g = spark.createDataFrame([(at(*p),) for p in ground], "vid long")
    return tables.Mesh(m.elements, m.vertices, m.edges, g)


def removed(v):
    return {r.vid: r.status for r in v.where("not keep").collect()}


def test_corner_hangs(spark):
    m = built(spark, [(0, 0), (1, 1)], [(0, 0), (1, 0)])
    v = detect(m)
    assert removed(v) == {at(2, 1): "hinged", at(2, 2): "hinged", at(1, 2): "hinged"}
    assert {r.gateway for r in v.where("not keep").collect()} == {at(1, 1)}


@pytest.mark.parametrize("cells,ground,gone", [
    ([(0, 0)], [(0, 0), (1, 0)], 0), ([(0, 0)], [(0, 0)], 4), ([(0, 0), (1, 1)], [(0, 0), (2, 2)], 0), ([(0, 0), (5, 5)], [(0, 0), (1, 0)], 4),
    ([(0, 0), (1, 1), (2, 2), (3, 3)], [(0, 0), (1, 0)], 9), ([(0, 0), (1, 1), (2, 2), (3, 3)], [(0, 0), (4, 4)], 0),
    ([(x, y) for x in range(3) for y in range(3) if (x, y) != (1, 1)], [(0, 0), (1, 0)], 0), ([(0, 0)], [], 4),
    ([(3, 7), (3, 9), (4, 6), (4, 8), (5, 7)], [(3, 7), (3, 8), (4, 8)], 3),
])
def test_hand_meshes(spark, cells, ground, gone):
    m = built(spark, cells, ground)
    assert len(removed(detect(m))) == gone
    assert len(removed(detect(m, method="serial"))) == gone


def test_label_methods_agree_on_the_cycling_mesh(spark):
    m = built(spark, [(3, 7), (3, 9), (4, 6), (4, 8), (5, 7)], [(3, 7), (3, 8), (4, 8)])
    want = set(removed(detect(m)))
    s = RunStats()
    assert set(removed(detect(m, method="bsp", stats=s))) == want and s.phases > 1
    assert set(removed(detect(m, local_limit=0))) == want
    assert set(removed(detect(m, method="blockwise", owner=partition.hash_parts(m.vertices, 2)))) == want
    assert set(removed(detect(m, method="bsp", restart="none"))) >= want
    k = blocks.rooted_verdict(m.vertices, m.edges, m.ground, local_limit=0)
    assert {r.vid for r in k.where("not keep").collect()} == want
    row = baselines.compare_verdicts(baselines.removal_bruteforce(m), detect(m)).first()
    assert row["agree"] == row["vertices"]


def test_cleaned_mesh_stays(spark):
    m = built(spark, [(0, 0), (1, 1), (5, 5)], [(0, 0), (1, 0)])
    assert [r.eid for r in mesh.remove_degenerate(m.elements, detect(m)).collect()] == [0]
    assert mesh.validate_mesh(m.elements).isEmpty()


def test_synthetic_truth(spark):
    cells, truth = tables.synth(spark, side=12, chain=2)
    m = tables.mesh_of(cells, tables.WIDE)
    assert set(removed(detect(m))) == {r.vid for r in truth.collect()}


def test_empty_mesh(spark):
    m = built(spark, [], [])
    assert detect(m).isEmpty()


def test_serial_beyond_two_million_edges(spark):
    n = 2_100_000
    e = spark.range(n).selectExpr("id u", "id + 1 v", "1 n_elem")
    m = tables.Mesh(None, spark.range(n + 1).selectExpr("id vid"), e, spark.createDataFrame([(0,), (n - 5,)], "vid long"))
    v = detect(m, method="serial")
    assert v.count() == n + 1 and v.schema.simpleString() == "struct<vid:bigint,status:string,keep:boolean,gateway:bigint>"
    assert removed(v) == {n - i: "hinged" for i in range(5)} and {r.gateway for r in v.where("not keep").collect()} == {n - 5}


def test_components_of_few_links_need_no_rounds(spark, monkeypatch):
    rows = [(i, i + 1) for i in range(0, 400) if i % 50 != 49] + [(7, 399), (500, 500), (901, 900)]
    edges = spark.createDataFrame(rows, "u long, v long").repartition(5)
    want = {i: (i // 50) * 50 for i in range(400)} | {i: 0 for i in range(350, 400)} | {500: 500, 900: 900, 901: 900}
    monkeypatch.setattr(comp, "BLOCK", 0)  # more links than a task takes: by rounds
    assert {r.vid: r.comp for r in comp.components(edges).collect()} == want
    monkeypatch.undo()
    monkeypatch.setattr(comp, "_large_star", None)
    assert {r.vid: r.comp for r in comp.components(edges).collect()} == want


def lattice(cells):
    edges, count = {}, {}
    for x, y in cells:
        ring = [at(x, y), at(x + 1, y), at(x + 1, y + 1), at(x, y + 1)]
        for a, b in zip(ring, ring[1:] + ring[:1], strict=True):
            edges[min(a, b), max(a, b)] = edges.get((min(a, b), max(a, b)), 0) + 1
    for (a, b), n in edges.items():
        if n == 1:
            count[a] = count.get(a, 0) + 1
            count[b] = count.get(b, 0) + 1
    vids = sorted({v for e in edges for v in e})
    return vids, list(edges), {v for v, n in count.items() if n > 2}


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(2, 7), st.integers(0, 5))
def test_random_meshes_three_ways(seed, size, grounds):
    rng = random.Random(seed)
    cells = [(x, y) for x in range(size) for y in range(size) if rng.random() < 0.5] or [(0, 0)]
    vids, edges, pot = lattice(cells)
    ground = rng.sample(vids, min(grounds, len(vids)))
    pos = {v: i for i, v in enumerate(vids)}
    u, w = np.array([a for a, _ in edges]), np.array([b for _, b in edges])
    code, _ = block_verdicts(np.array(vids), u, w, np.array(sorted(ground), np.int64))
    starts, nbrs = csr(len(vids), np.array([pos[a] for a in u]), np.array([pos[b] for b in w]))
    labels, _ = queue_labels(len(vids), starts, nbrs, [pos[g] for g in ground], np.array([v in pot for v in vids]))
    near = {i: set(map(int, nbrs[starts[i] : starts[i + 1]])) for i in range(len(vids))}

    def reach(without):
        seen, todo = set(), [pos[g] for g in ground if pos[g] != without]
        seen.update(todo)
        while todo:
            for y in near[todo.pop()]:
                if y not in seen and y != without:
                    seen.add(y)
                    todo.append(y)
        return seen

    cut = [reach(s) for s in range(len(vids))]
    every = reach(-1)
    for i, v in enumerate(vids):
        if v in ground:
            seen, todo = {i}, [i]
            while todo:
                for y in near[todo.pop()] - seen:
                    seen.add(y)
                    todo.append(y)
            keep = any(pos[g] in seen and g != v for g in ground)
        else:
            keep = i in every and all(i in cut[s] for s in range(len(vids)) if s != i)
        assert (code[i] == 2) == keep
        assert (len(labels[i]) == 2) == keep
        assert (code[i] == 0) == (i not in every)


def test_separation_pairs_against_removal(spark):
    rng = random.Random(5)
    pairs = sorted({tuple(sorted(rng.sample(range(14), 2))) for _ in range(22)})

    def parts(gone):
        left, n = {x for e in pairs for x in e} - gone, 0
        while left:
            n, todo = n + 1, [left.pop()]
            while todo:
                x = todo.pop()
                near = {b if a == x else a for a, b in pairs if x in (a, b)} & left
                left -= near
                todo += near
        return n

    alone = {x for x in range(14) if parts({x}) > parts(set())}
    vids = sorted({x for e in pairs for x in e} - alone)
    want = {(s, t) for s in vids for t in vids if s < t and parts({s, t}) > parts({s})}
    edges = spark.createDataFrame([*pairs, pairs[0][::-1], (3, 3)], "u long, v long")
    assert {tuple(r) for r in blocks.separation_pairs(edges).collect()} == want and want
    with pytest.raises(ValueError):
        blocks.separation_pairs(edges, limit=5)
