"""The experiments: each gives a row for every value of its parameter, with sizes, time, rounds and shuffle.

``seconds`` is the wall clock of detection with the mesh already written; ``exchange`` the share of the
tasks' time spent in writing shuffle files and waiting for them, beside which the rest is
propagation; ``agree`` the share of vertices whose verdict is the expected one, where a truth is known.
"""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshground.operators import baselines, partition
from meshground.operators.detect import RunStats, detect
from meshground.operators.mesh import candidates
from meshground.plans.scaling import shuffle_parts, solver_step
from meshground.plans.staging import staged
from meshground.sources import tables as T

ROW = (
    "workload string, parameter string, value string, method string, vertices long, elements long, grounded long, potential long, removed long, "
    "seconds double, phases int, rounds int, switches int, contracted long, shuffle_bytes long, exchange double, agree double"
)


def tasks_since(spark: SparkSession, first: int) -> tuple[int, int, float]:
    """(last stage, shuffle bytes written, share of task time in exchange) of the stages after ``first``."""
    sc = spark.sparkContext
    store = sc._jsc.sc().statusStore()
    stages = store.stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
    last, written, busy, waited = first, 0, 0.0, 0.0
    for i in range(stages.size()):
        s = stages.apply(i)
        if s.stageId() > first:
            last = max(last, s.stageId())
            written += s.shuffleWriteBytes()
            busy += s.executorRunTime()
            waited += s.shuffleWriteTime() / 1e6 + s.shuffleFetchWaitTime()
    return last, written, waited / busy if busy else 0.0


def measured(spark: SparkSession, workload: str, parameter: str, value, mesh: T.Mesh, truth: DataFrame | None = None, method: str = "contract", parts: int | None = None, **how) -> tuple:
    """One row of ``ROW`` for one run of a method over a written mesh."""
    stats = RunStats()
    cand = staged(candidates(mesh.edges, "boundary" if mesh.elements is not None else "all"), "cand")
    before, _, _ = tasks_since(spark, -1)
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    with shuffle_parts(spark, parts):
        start = time.perf_counter()
        v = staged(detect(mesh, method=method, cand=cand, stats=stats, **how), "verdict")
        took = time.perf_counter() - start
    _, written, exchange = tasks_since(spark, before)
    agree = None
    if truth is not None:
        c = baselines.compare_verdicts(v, truth).first()
        agree = c["agree"] / c["vertices"] if c["vertices"] else None
    n = lambda df: df.count() if df is not None else None
    return (
        workload, parameter, str(value), method, v.count(), n(mesh.elements), n(mesh.ground), cand.count(), v.where("not keep").count(),
        took, stats.phases, stats.rounds, stats.switches, stats.notes.get("contracted_edges"), written, exchange, agree,
    )


def _table(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, ROW)


def _synthetic(spark: SparkSession, **spec) -> tuple[T.Mesh, DataFrame]:
    cells, truth = T.synth(spark, **spec)
    mesh = T.settled(T.mesh_of(cells, T.WIDE))
    gone = truth.withColumn("gone", F.lit(True))
    return mesh, staged(mesh.vertices.join(gone, "vid", "left").select("vid", F.col("gone").isNull().alias("keep")), "truth")


def _one_vertex(mesh: T.Mesh) -> T.Mesh:
    """The mesh with its middle vertex, by id, as the only grounded one."""
    middle = mesh.vertices.agg(F.percentile_approx("vid", 0.5, 10_000).alias("m"))
    return replace(mesh, ground=staged(mesh.vertices.join(F.broadcast(middle), F.col("vid") == F.col("m"), "left_semi").select("vid"), "ground"))


def _rung(spark: SparkSession, sf_dir: str, k: int) -> T.Mesh:
    return T.settled(T.mesh_of(T.ladder(spark, sf_dir, k), T.WIDE))


def meshes(spark: SparkSession, sf_dir: str, rungs: tuple[int, ...] = (4, 3, 2, 1, 0)) -> DataFrame:
    """The ladder of resolutions, each four times the one before."""
    return _table(spark, [measured(spark, "meshes", "rung", k, _rung(spark, sf_dir, k)) for k in rungs])


def strong_real(spark: SparkSession, sf_dir: str, parts: tuple[int, ...] = (1, 2, 4, 8)) -> DataFrame:
    """The finest table mesh over more and more partitions."""
    mesh = _rung(spark, sf_dir, 0)
    return _table(spark, [measured(spark, "strong_real", "partitions", p, mesh, parts=p) for p in parts])


def strong_synthetic(spark: SparkSession, sf_dir: str, side: int = 400, parts: tuple[int, ...] = (1, 2, 4, 8)) -> DataFrame:
    """The same over a generated mesh."""
    mesh, truth = _synthetic(spark, side=side)
    return _table(spark, [measured(spark, "strong_synthetic", "partitions", p, mesh, truth, parts=p) for p in parts])


def weak_real(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partitions in proportion to the rung's vertices."""
    return _table(spark, [measured(spark, "weak_real", "partitions", p, _rung(spark, sf_dir, k), parts=p) for p, k in ((1, 2), (4, 1), (16, 0))])


def weak_synthetic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """About 3,900 vertices to a partition."""
    return _table(spark, [measured(spark, "weak_synthetic", "partitions", p, *_synthetic(spark, side=side), parts=p) for p, side in ((1, 62), (4, 124), (16, 248))])


def ground_share(spark: SparkSession, sf_dir: str, side: int = 240, small: int = 12) -> DataFrame:
    """From one grounded vertex to 89 %; label spreading on a small mesh shows the rounds."""
    rows = []
    for value in ("one vertex", 0.01, 0.05, 0.12, 0.5, 0.89):
        for method, n in (("contract", side), ("bsp", small)):
            mesh, truth = _synthetic(spark, side=n, ground_frac=value if value != "one vertex" else 0.5)
            if value == "one vertex":
                mesh, truth = _one_vertex(mesh), None
            # on the small mesh a share of 1 % may ground nothing; what the generator removes is true only of grounded blocks
            rows.append(measured(spark, "ground_share", "share", value, mesh, truth if n == side else None, method))
    return _table(spark, rows)


def _swept(spark: SparkSession, workload: str, name: str, values: tuple, fixed: dict, rounds: tuple = (), small: dict | None = None) -> DataFrame:
    """Contraction over all values, and label spreading over the few of ``rounds``, on meshes of ``small``."""
    rows = [measured(spark, workload, name, x, *_synthetic(spark, **(fixed | {name: x}))) for x in values]
    rows += [measured(spark, workload, name, x, *_synthetic(spark, **((small or {}) | {name: x})), "bsp") for x in rounds]
    return _table(spark, rows)


def complex_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Length of strips that return to the block."""
    return _swept(spark, "complex_length", "complex_len", (1, 2, 8, 32, 215), {"side": 240, "n_complex": 1}, (1, 4), {"side": 12, "n_complex": 1})


def complex_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number of such strips; the top of the published range needs a longer rim than the default side has."""
    return _swept(spark, "complex_count", "n_complex", (8, 32, 127), {"side": 512, "complex_len": 1}, (1, 3), {"side": 12, "complex_len": 1})


def degenerate_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Length of strips that hang; rounds of label spreading grow with it, contraction doesn't."""
    return _swept(spark, "degenerate_length", "degen_len", (1, 30, 300, 3000), {"side": 60, "n_degen": 3}, (1, 6, 24), {"side": 10, "n_complex": 1, "n_degen": 2, "ground_frac": 0.5})


def degenerate_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number of strips that hang."""
    return _swept(spark, "degenerate_count", "n_degen", (1, 10, 65, 100), {"side": 302}, (1, 3), {"side": 12, "n_complex": 1})


def chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells that follow one another corner to corner below the hanging strips."""
    return _swept(spark, "chains", "chain", (0, 2, 6, 40), {"side": 90}, (0, 3), {"side": 10, "n_complex": 1, "n_degen": 1, "ground_frac": 0.5})


def against_serial(spark: SparkSession, sf_dir: str, rungs: tuple[int, ...] = (3, 2, 1, 0)) -> DataFrame:
    """Contraction and the one-machine baseline over the ladder, the reading of the mesh included in both."""
    rows = []
    for k in rungs:
        mesh = _rung(spark, sf_dir, k)
        exact = staged(detect(mesh, method="serial").select("vid", "keep"), "exact")
        rows += [measured(spark, "against_serial", "rung", k, mesh, exact, m) for m in ("contract", "serial")]
    return _table(spark, rows)


def every_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All steps of the two evolving meshes, each in one run."""
    return _table(spark, [measured(spark, "every_step", "mesh", name, T.settled(T.mesh_of(make(spark, sf_dir)))) for name, make in (("pulse", T.pulse), ("tide", T.tide))])


def graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """General graphs, where every vertex may be a cut vertex."""
    made = (("supply", T.supply), ("trade", T.trade), ("org", T.org), ("weblinks", T.weblinks), ("dupgraph", T.dupgraph), ("threads", T.threads))
    return _table(spark, [measured(spark, "graphs", "graph", name, T.settled(make(spark, sf_dir))) for name, make in made])


def partitioners(spark: SparkSession, sf_dir: str, parts: int = 4) -> DataFrame:
    """(partitioner, cut_edges, ghosts, most_owned, mean_owned, rounds, seconds) of owner-computes."""
    mesh = T.settled(T.mesh_of(T.coarse(spark, sf_dir), T.WIDE))
    out = None
    for name, make in (("linear", partition.linear_parts), ("curve", partition.curve_parts), ("inertial", partition.inertial_parts), ("hash", partition.hash_parts)):
        owner, stats = staged(make(mesh.vertices, parts), "owner"), RunStats()
        start = time.perf_counter()
        detect(mesh, method="blockwise", owner=owner, stats=stats).write.format("noop").mode("overwrite").save()
        q = baselines.partition_quality(mesh.edges, owner)
        row = q.select(F.lit(name).alias("partitioner"), "cut_edges", "ghosts", "most_owned", "mean_owned", F.lit(stats.rounds).alias("rounds"), F.lit(time.perf_counter() - start).alias("seconds"))
        out = row if out is None else out.unionByName(row)
    return out


def solver(spark: SparkSession, sf_dir: str, steps: int = 8) -> DataFrame:
    """(mesh, vertices, unreached, residual) after some relaxations with and without the degenerate parts.

    The residual is the mean change of the last relaxation; vertices of floating parts never hear of
    the held values, which makes the system singular.
    """
    mesh = T.settled(T.mesh_of(T.coarse(spark, sf_dir), T.WIDE))
    keep = staged(detect(mesh).where("keep").select("vid"), "kept")
    e = mesh.edges.select("u", "v", "n_elem")
    clean = replace(
        mesh, elements=None, vertices=mesh.vertices.join(keep, "vid", "left_semi"), ground=mesh.ground.join(keep, "vid", "left_semi"),
        edges=staged(e.join(keep.withColumnRenamed("vid", "u"), "u", "left_semi").join(keep.withColumnRenamed("vid", "v"), "v", "left_semi"), "edges"),
    )
    out = None
    for name, m in (("whole", mesh), ("cleaned", clean)):
        x = None
        for _ in range(steps):
            last, x = x, staged(solver_step(m, x), "x")
        change = x.join(last.withColumnRenamed("x", "was"), "vid").agg(F.avg(F.abs(F.col("x") - F.col("was"))).alias("residual"))
        row = m.vertices.agg(F.count(F.lit(1)).alias("vertices")).crossJoin(x.agg(F.count_if(F.col("x") == 0).alias("unreached"))).crossJoin(change).select(F.lit(name).alias("mesh"), "vertices", "unreached", "residual")
        out = row if out is None else out.unionByName(row)
    return out


def tightness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(vertices, potential, cut, missed): the boundary rule against the true cut vertices; none may be missed."""
    mesh = T.settled(T.mesh_of(T.coarse(spark, sf_dir), T.WIDE))
    some, true = candidates(mesh.edges), candidates(mesh.edges, "exact").withColumn("cut", F.lit(True))
    j = some.withColumn("pot", F.lit(True)).join(true, "vid", "full")
    n = mesh.vertices.agg(F.count(F.lit(1)).alias("vertices"))
    return n.crossJoin(j.agg(F.count("pot").alias("potential"), F.count("cut").alias("cut"), F.count_if(F.col("pot").isNull()).alias("missed")))


def ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Schedules, restarts, candidates and methods on one mesh, with the share of right verdicts."""
    mesh = T.settled(T.mesh_of(T.coarse(spark, sf_dir), T.WIDE))
    exact = staged(detect(mesh, method="serial").select("vid", "keep"), "exact")
    owner = staged(partition.inertial_parts(mesh.vertices, 4), "owner")
    runs = (
        ("two_frontier", "bsp", {}), ("single_frontier", "bsp", {"schedule": "single_frontier"}), ("one_phase", "bsp", {"restart": "none"}),
        ("trigger", "bsp", {"restart": "trigger", "max_phases": 6, "unsettled": True}), ("owner_computes", "blockwise", {"owner": owner}), ("contract", "contract", {}), ("contract_distributed", "contract", {"local_limit": 0}),
    )
    return _table(spark, [measured(spark, "ablations", "variant", name, mesh, exact, method, **kw) for name, method, kw in runs])


def work_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids sent for each directed edge over growing blocks; at most two an edge and phase."""
    from meshground.plans.scaling import send_counts

    out = None
    for side in (6, 12, 18):
        mesh, _ = _synthetic(spark, side=side, n_complex=1, n_degen=2)
        row = send_counts(mesh).select(F.lit(side).alias("side"), "phase", "sends", "busiest", "directed_edges", "work_ratio", (F.col("busiest") <= 2).alias("within_bound"))
        out = row if out is None else out.unionByName(row)
    return out


WORKLOADS = {
    "w1_meshes": meshes, "w2_strong_real": strong_real, "w3_strong_synthetic": strong_synthetic, "w4_weak_real": weak_real, "w5_weak_synthetic": weak_synthetic,
    "w6_ground_share": ground_share, "w7_complex_length": complex_length, "w8_complex_count": complex_count, "w9_degenerate_length": degenerate_length,
    "w10_degenerate_count": degenerate_count, "w11_against_serial": against_serial, "w12_every_step": every_step, "w14_chains": chains, "w15_graphs": graphs,
    "w16_solver": solver, "w17_partitioners": partitioners, "candidate_tightness": tightness, "ablations": ablations, "work_model": work_model,
}

