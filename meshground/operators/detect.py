"""Which vertices are held by the ground: label spreading, its block form, and contraction.

A vertex is kept when it has two routes to two grounded vertices that share nothing but itself.
Labels have room for two ground ids, each with the neighbour that handed it over.  Ordinary
vertices hand on all they hold; potential cut vertices hand one id to each neighbour, their own once
they hold two.  Everything spreads in rounds over snapshots, so a potential point speaks to all its
neighbours at once.

Why restarts with every full potential point end right.  Never too much: let one vertex s cut a
part D off from all ground.  D hears only from s, s is a potential point, and in its first speaking
round of a phase it tells all its D-neighbours the same id; each then lists it as a giver.  D's half
labels are cleared between phases, so D never holds two ids.  Never too little: take a phase that
fills no further vertex, and a connected set of vertices that aren't full.  Its full neighbours are
potential points (an ordinary one would have filled it), all full since the phase began, so each
sent its own id.  Two different ids in the set would meet on an edge and fill a vertex.  So it has
one source: a single gateway, a lone grounded vertex, or nothing.

Methods: ``bsp`` (a Spark job per round; rounds grow with the diameter), ``blockwise`` (each owner
sweeps its part and one layer of ghosts to a fixed point between exchanges) and ``contract`` (default:
connected regions of vertices that are no potential points share everything, so each becomes one
node; rounds grow with the logarithm of the mesh).
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from meshground.operators import regions
from meshground.operators.components import components, distinct
from meshground.operators.mesh import both_ways, candidates
from meshground.operators.serial import block_verdicts, contracted_verdicts
from meshground.plans.shipping import ship
from meshground.plans.staging import dispose, staged
from meshground.sources.tables import Mesh

#: Edges of a graph that one task may solve in memory, with its 32-bit places.
LOCAL_EDGES = 20_000_000
SERIAL_EDGES = 100_000_000


@dataclass
class RunStats:
    """What a run counted: phases, rounds, frontier switches, offers, and whether it settled."""

    phases: int = 0
    rounds: int = 0
    switches: int = 0
    converged: bool = True
    notes: dict = field(default_factory=dict)
    #: With ``trace`` the label methods keep what each round sent, as (phase, src, dst, gid).
    trace: bool = False
    sent: list[DataFrame] = field(default_factory=list)


def seed_state(vertices: DataFrame, cand: DataFrame, ground: DataFrame) -> DataFrame:
    """(vid, is_pot, is_ground, g1, f1, g2, f2, active): grounded vertices hold their own id."""
    c = cand.select("vid", F.lit(True).alias("is_pot"))
    g = ground.select("vid", F.lit(True).alias("is_ground"))
    s = vertices.select("vid").join(c, "vid", "left").join(g, "vid", "left").select("vid", F.coalesce("is_pot", F.lit(False)).alias("is_pot"), F.coalesce("is_ground", F.lit(False)).alias("is_ground"))
    own, none = F.when(F.col("is_ground"), F.col("vid")), F.lit(None).cast("long")
    return s.select("vid", "is_pot", "is_ground", own.alias("g1"), own.alias("f1"), none.alias("g2"), none.alias("f2"), F.col("is_ground").alias("active"))


def offers(speakers: DataFrame, adj: DataFrame) -> DataFrame:
    """(dst, gid, src, src_pot): what active vertices hand to each neighbour."""
    one = F.when(F.col("g2").isNotNull(), F.col("vid")).otherwise(F.col("g1"))
    ids = F.when(F.col("is_pot"), F.array(one)).otherwise(F.array("g1", "g2"))
    rows = speakers.where("g1 is not null").select("vid", "is_pot", ids.alias("ids")).join(adj, "vid")
    return rows.select(F.col("nbr").alias("dst"), F.explode("ids").alias("gid"), F.col("vid").alias("src"), F.col("is_pot").alias("src_pot")).where("gid is not null")


def absorb(state: DataFrame, given: DataFrame) -> DataFrame:
    """State with the least and the greatest new id taken, as far as there is room; ``changed`` marks labels that grew.

    Of several givers of an id a potential point is noted before others, then the least.
    """
    held = state.where("g2 is null").select(F.col("vid").alias("dst"), F.col("g1").alias("h"), F.col("f1").alias("hf"))
    by = lambda gid: F.min(F.struct(gid, (~F.col("src_pot")).alias("o"), "src"))
    got = (
        given.join(held, "dst")
        .where("(h is null or gid <> h) and not (src_pot and hf is not null and src = hf)")
        .groupBy(F.col("dst").alias("vid"))
        .agg(by(F.col("gid").alias("k")).alias("a"), by((-F.col("gid")).alias("k")).alias("z"))
        .select("vid", F.col("a.k").alias("a1"), F.col("a.src").alias("b1"), F.when(F.col("a.k") != -F.col("z.k"), -F.col("z.k")).alias("a2"), F.when(F.col("a.k") != -F.col("z.k"), F.col("z.src")).alias("b2"))
    )
    s = state.join(got, "vid", "left")
    empty, grown = F.col("g1").isNull(), F.col("a1").isNotNull()
    return s.select(
        "vid", "is_pot", "is_ground",
        F.when(empty, F.col("a1")).otherwise(F.col("g1")).alias("g1"),
        F.when(empty, F.col("b1")).otherwise(F.col("f1")).alias("f1"),
        F.when(empty, F.col("a2")).otherwise(F.coalesce("g2", "a1")).alias("g2"),
        F.when(empty, F.col("b2")).otherwise(F.coalesce("f2", "b1")).alias("f2"),
        "active", grown.alias("changed"),
    )


def _written(state: DataFrame) -> DataFrame:
    """The staged state; how many wait in each frontier and how many are full is observed as it is written."""
    seen = Observation()
    n = lambda test: F.count_if(F.expr(test))
    out = staged(state.observe(seen, n("active and not is_pot").alias("plain"), n("active and is_pot").alias("points"), n("g2 is not null").alias("full")), "state")
    out._seen = seen.get
    return out


def _seen(state: DataFrame) -> dict:
    if not hasattr(state, "_seen"):
        n = lambda test: F.count_if(F.expr(test))
        state._seen = state.agg(n("active and not is_pot").alias("plain"), n("active and is_pot").alias("points"), n("g2 is not null").alias("full")).first().asDict()
    return state._seen


def _waiting(state: DataFrame) -> tuple[int, int]:
    seen = _seen(state)
    return seen["plain"], seen["points"]


def _round(state: DataFrame, adj: DataFrame, who: str, stats: RunStats) -> DataFrame:
    given = offers(state.where(f"active and {who}"), adj)
    if stats.trace:
        given = staged(given, "sent")
        stats.sent.append(given.select(F.lit(stats.phases).alias("phase"), "src", "dst", "gid"))
    nxt = absorb(state, given)
    out = _written(nxt.withColumn("active", F.col("changed") | (F.col("active") & ~F.expr(who))).drop("changed"))
    stats.rounds += 1
    return out


def propagate(state: DataFrame, adj: DataFrame, stats: RunStats, schedule: str = "two_frontier", sweep=None) -> DataFrame:
    """Spread until nothing is active; ordinary vertices first, then all waiting potential points once."""
    last = None
    while True:
        plain, points = _waiting(state)
        if not plain and not points:
            return state
        who = "true" if schedule == "single_frontier" else "not is_pot" if plain else "is_pot"
        stats.switches += last is not None and who != last
        last = who
        before = state
        state = sweep(state) if sweep and who == "not is_pot" else _round(state, adj, who, stats)
        dispose(before)


def _restart(state: DataFrame, adj: DataFrame, mode: str) -> DataFrame:
    """Half labels cleared; full potential points that may still have something to say made active."""
    half = state.where("g2 is null").select(F.col("vid").alias("nbr"), F.col("g1").alias("h"))
    full = state.where("is_pot and g2 is not null").select("vid")
    near = full.join(adj, "vid").join(half, "nbr")
    if mode == "trigger":
        near = near.where("h is not null and h <> vid")
    again = near.select("vid").distinct().withColumn("_a", F.lit(True))
    s = state.join(again, "vid", "left")
    clear = F.col("g2").isNull()
    own = F.when(F.col("is_ground") & F.lit(mode == "monotone"), F.col("vid"))
    return s.select(
        "vid", "is_pot", "is_ground", F.when(clear, own).otherwise(F.col("g1")).alias("g1"), F.when(clear, own).otherwise(F.col("f1")).alias("f1"), "g2", "f2",
        (F.coalesce("_a", F.lit(False)) | (clear & own.isNotNull())).alias("active"),
    )


def _phases(state: DataFrame, adj: DataFrame, stats: RunStats, restart: str, schedule: str, max_phases: int, sweep=None, seeds: DataFrame | None = None, unsettled: bool = False) -> DataFrame:
    """Propagation until restarts bring nothing new; ``seeds`` are lone ids of regions, put back at restarts."""
    full = -1
    while True:
        stats.phases += 1
        state = propagate(state, adj, stats, schedule, sweep)
        if restart == "none":
            return state
        count = _seen(state)["full"]
        if restart == "monotone" and count == full:
            return state
        full = count
        if stats.phases >= max_phases:
            stats.converged = False
            if not unsettled:
                raise RuntimeError(f"not settled after {max_phases} phases")
            return state
        again = _restart(state, adj, restart)
        if seeds is not None:
            own = F.col("g2").isNull() & F.col("seed").isNotNull()
            again = again.join(seeds, "vid", "left").withColumns({c: F.when(own, F.col("seed")).otherwise(F.col(c)) for c in ("g1", "f1")}).drop("seed")
        nxt = _written(again)
        if restart == "trigger" and not any(_waiting(nxt)):
            return state
        state = nxt


def verdict(state: DataFrame) -> DataFrame:
    """(vid, status, keep, gateway) of final labels."""
    status = F.when(F.col("g2").isNotNull(), "grounded").when(F.col("g1").isNotNull(), "hinged").otherwise("floating")
    return state.select("vid", status.alias("status"), F.col("g2").isNotNull().alias("keep"), F.when(F.col("g2").isNull(), F.col("g1")).alias("gateway"))


def _local_sweep(adj: DataFrame, owner: DataFrame, stats: RunStats):
    """Owner-computes sweeps of ordinary vertices: local fixed points over parts with one ghost layer."""
    mine = adj.join(owner, "vid").select("part", "vid", "nbr")
    member = mine.select("part", "vid").union(mine.select("part", F.col("nbr").alias("vid"))).distinct()
    mine, member = staged(mine, "parts"), staged(member, "members")
    ship(adj.sparkSession)

    def block(key, rows, edges):
        import pandas as pd

        from meshground.operators.detect import spread_block

        return pd.DataFrame(spread_block(rows, edges), columns=["dst", "gid", "src", "src_pot"])

    def sweep(state: DataFrame) -> DataFrame:
        live = member.join(state, "vid")
        touched = live.where("active and not is_pot").select("part").distinct()
        live, near = live.join(touched, "part", "left_semi"), mine.join(touched, "part", "left_semi")
        got = live.groupBy("part").cogroup(near.groupBy("part")).applyInPandas(block, "dst long, gid long, src long, src_pot boolean")
        nxt = absorb(state, staged(got, "pushed"))
        stats.rounds += 1
        return _written(nxt.withColumn("active", F.col("changed") | (F.col("active") & F.col("is_pot"))).drop("changed"))

    return sweep


def spread_block(rows, edges) -> list[tuple]:
    """Ordinary spreading inside one part: ids that its vertices and ghosts newly get, with givers."""
    label = {v: [x for x in (a, b) if x == x and x is not None] for v, a, b in zip(rows["vid"], rows["g1"], rows["g2"], strict=True)}
    pot = dict(zip(rows["vid"], rows["is_pot"], strict=True))
    nbrs: dict = {}
    for v, n in zip(edges["vid"], edges["nbr"], strict=True):
        nbrs.setdefault(v, []).append(n)
    todo = [v for v, a, p in zip(rows["vid"], rows["active"], rows["is_pot"], strict=True) if a and not p]
    out = []
    while todo:
        nxt = []
        for x in sorted(todo):
            for y in nbrs.get(x, ()):
                theirs = label[y]
                before = len(theirs)
                for i in sorted(label[x]):
                    if i not in theirs and len(theirs) < 2:
                        theirs.append(i)
                        out.append((int(y), int(i), int(x), False))
                if len(theirs) > before and not pot[y]:
                    nxt.append(y)
        todo = nxt
    return out


def _in_one_task(frames: list[DataFrame], solve) -> DataFrame:
    """(vid, code, gateway) from ``solve``, which one task gives the columns of all frames (longs, no nulls) as arrays.

    Rows travel packed both ways, and nothing passes through the driver.
    """
    none = np.zeros(0, np.int64)
    widths = [len(df.columns) for df in frames]

    def run(batches):
        held = [[] for _ in widths]
        for batch in batches:
            for k, data in zip(batch.column("kind").to_pylist(), batch.column("data"), strict=True):
                held[k].append(np.frombuffer(data.as_py(), np.int64).reshape(widths[k], -1))
        cols = []
        for i, w in enumerate(widths):
            cols += [np.concatenate([x[c] for x in held[i]]) if held[i] else none for c in range(w)]
            held[i].clear()
        vid, code, gate, has = solve(*cols)
        for i in range(0, len(vid), regions.HELD):
            rows = [np.asarray(x[i : i + regions.HELD], np.int64) for x in (vid, code, gate, has)]
            yield from regions.packed(0, {regions.VERDICT: regions.pieces(rows)}).to_batches()

    packed = reduce(DataFrame.unionByName, [regions.dealt(df, i, none) for i, df in enumerate(frames)])
    out = regions.undealt(staged(packed.repartition(1).mapInArrow(run, regions.PACKED), "solved"), regions.VERDICT, ["vid", "code", "gateway", "has"])
    return out.select("vid", F.col("code").cast("byte").alias("code"), F.when(F.col("has") > 0, F.col("gateway")).alias("gateway"))


def _named(found: DataFrame) -> DataFrame:
    """(vid, status, keep, gateway) of (vid, code, gateway)."""
    status = F.when(F.col("code") == 2, "grounded").when(F.col("code") == 1, "hinged").otherwise("floating")
    return found.select("vid", status.alias("status"), (F.col("code") == 2).alias("keep"), "gateway")


def serial_verdict(vertices: DataFrame, edges: DataFrame, ground: DataFrame, limit: int = SERIAL_EDGES) -> DataFrame:
    """The block form on one machine, in a task of its own, for at most ``limit`` edges and twice as many vertices."""
    if edges.count() > limit:
        raise ValueError(f"more than {limit} edges for one machine")
    if vertices.count() > 2 * limit:
        raise ValueError(f"more than {2 * limit} vertices for one machine")

    def solve(v, u, w, g):
        vids, g = distinct(v), distinct(g)
        code, gate = block_verdicts(vids, u, w, g[np.isin(g, vids, assume_unique=True)])
        has = gate >= 0
        return vids, code, np.where(has, vids[gate], 0) if len(vids) else gate, has

    return _named(_in_one_task([vertices.select("vid"), edges.select("u", "v"), ground.select("vid")], solve))


def _contract(mesh: Mesh, cand: DataFrame, stats: RunStats, local_limit: int, max_phases: int) -> DataFrame:
    bounds = regions.bounds_of(mesh.edges, mesh.edges.count())
    parts = staged(regions.regions(mesh.vertices, mesh.edges, cand, mesh.ground, bounds), "regions")
    said = regions.undealt(parts, regions.NODE, ["vid", "is_pot", "open", "linked", "ids", "low", "top"])
    said = said.select("vid", (F.col("is_pot") > 0).alias("is_pot"), "open", "linked", F.when(F.col("ids") > 0, F.col("low")).alias("s1"), F.when(F.col("ids") > 0, F.col("top")).alias("s2"))
    outer, shared, joined = regions.undealt(parts, regions.LINK, ["u", "v"]), None, None
    nodes = said.where("open = 0")
    if len(bounds):
        half, pick = regions.undealt(parts, regions.HALF, ["u", "v", "node", "pot", "own"]), lambda c, own: F.max(F.when(F.col("own") == own, F.col(c)))
        between = half.groupBy("u", "v").agg(pick("node", 1).alias("nu"), pick("pot", 1).alias("pu"), pick("node", 0).alias("nv"), pick("pot", 0).alias("pv"))
        between = staged(between.where("nu is not null and nv is not null"), "between")
        same = staged(components(between.where("pu + pv = 0").select(F.col("nu").alias("u"), F.col("nv").alias("v"))), "same")
        name = lambda df, c: df.join(same.select(F.col("vid").alias(c), F.col("comp").alias("_c")), c, "left").withColumn(c, F.coalesce("_c", c)).drop("_c")
        far = between.where("pu + pv > 0")
        loose = regions.undealt(parts, regions.OPEN, ["u", "v"]).unionByName(far.select(F.col("nu").alias("u"), F.col("nv").alias("v")))
        loose = name(name(loose, "u"), "v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).where("u <> v").distinct()
        outer = outer.unionByName(loose)
        # an open region is one node with its parts in other blocks; a part may be linked by edges that lead there
        shared = staged(name(said.where("open = 1").withColumn("own", F.col("vid")), "vid"), "shared")
        one = lambda n, p: far.where(f"{p} = 0").select(F.col(n).alias("vid"), F.lit(1).cast("long").alias("linked"))
        reached = name(one("nu", "pu").unionByName(one("nv", "pv")).distinct(), "vid")
        joined = shared.select("vid", "linked", "s1", "s2").unionByName(reached.select("vid", "linked", *[F.lit(None).cast("long").alias(c) for c in ("s1", "s2")]))
        joined = staged(joined.groupBy("vid").agg(F.max("linked").alias("linked"), F.min("s1").alias("s1"), F.max("s2").alias("s2")), "joined")
        nodes = nodes.select("vid", "is_pot", "s1", "s2").unionByName(joined.where("linked = 1").select("vid", F.lit(False).alias("is_pot"), "s1", "s2"))
    two = F.when(F.col("s2") > F.col("s1"), F.col("s2"))
    nodes, outer = staged(nodes.select("vid", "is_pot", "s1", two.alias("s2")), "nodes"), staged(outer, "contracted")
    size = outer.count()
    stats.notes |= {"contracted_edges": size}
    if size <= local_limit:  # at most two nodes for each edge, and two ids for each node
        final = _solve_small(nodes, outer)
    else:
        state = nodes.select("vid", "is_pot", F.col("s1").isNotNull().alias("is_ground"), F.col("s1").alias("g1"), F.col("s1").alias("f1"), F.col("s2").alias("g2"), F.col("s2").alias("f2"), F.col("s1").isNotNull().alias("active"))
        lone = nodes.where("s1 is not null and s2 is null").select("vid", F.col("s1").alias("seed"))
        done = _phases(_written(state), staged(both_ways(outer), "adj"), stats, "monotone", "two_frontier", max_phases, seeds=staged(lone, "lone"))
        final = verdict(done).select("vid", F.when(F.col("status") == "grounded", 2).when(F.col("status") == "hinged", 1).otherwise(0).cast("byte").alias("code"), "gateway")
    if shared is not None:
        # a node without a neighbour needs no search: its own ids decide
        alone = joined.where("linked = 0").select("vid", F.when(two.isNotNull(), 2).when(F.col("s1").isNotNull(), 1).otherwise(0).cast("byte").alias("code"), F.when(two.isNull(), F.col("s1")).alias("gateway"))
        final = final.unionByName(shared.select("vid", "own").join(final.unionByName(alone), "vid").select(F.col("own").alias("vid"), "code", "gateway"))
    found = final.select("vid", "code", F.coalesce("gateway", F.lit(0)).alias("gateway"), F.col("gateway").isNotNull().alias("has"))
    return _named(regions.finals(parts, found, bounds))


def _solve_small(nodes: DataFrame, outer: DataFrame) -> DataFrame:
    """Blocks of the contracted graph, in one task."""

    def solve(vid, pot, u, v, node, s1, s2):
        order = np.argsort(vid)
        ids = vid[order]
        return ids, *contracted_verdicts(ids, pot[order] > 0, u, v, node, s1, s2, s1 != s2)

    seeds = nodes.where("s1 is not null").select("vid", "s1", F.coalesce("s2", "s1").alias("s2"))
    return _in_one_task([nodes.select("vid", "is_pot"), outer.select("u", "v"), seeds], solve)


def detect(
    mesh: Mesh, method: str = "contract", cand: DataFrame | None = None, restart: str = "monotone", schedule: str = "two_frontier", owner: DataFrame | None = None,
    max_phases: int = 50, local_limit: int = LOCAL_EDGES, keep_grounded: bool = False, min_paths: int = 2, stats: RunStats | None = None, unsettled: bool = False,
) -> DataFrame:
    """(vid, status, keep, gateway) of every vertex of a mesh or graph.

    ``cand`` defaults to the boundary rule where there are elements, to all vertices elsewhere.
    ``keep_grounded`` never drops a grounded vertex; ``min_paths=1`` drops floating vertices only.
    A method that has not settled after ``max_phases`` raises, unless ``unsettled`` asks for what it has.
    """
    stats = stats if stats is not None else RunStats()
    if not hasattr(mesh.edges, "_staged_path"):
        mesh = replace(mesh, edges=staged(mesh.edges, "mesh-edges"))
    if cand is None:
        cand = candidates(mesh.edges, "boundary" if mesh.elements is not None else "all")
    if method == "serial":
        out = serial_verdict(mesh.vertices, mesh.edges, mesh.ground)
    elif method == "contract":
        out = _contract(mesh, cand, stats, local_limit, max_phases)
    elif method in ("bsp", "blockwise"):
        adj = staged(both_ways(mesh.edges), "adj")
        state = _written(seed_state(mesh.vertices, cand, mesh.ground.select("vid").distinct().join(mesh.vertices, "vid", "left_semi")))
        if method == "blockwise" and owner is None:
            raise ValueError("blockwise needs the owner of each vertex")
        sweep = _local_sweep(adj, owner, stats) if method == "blockwise" else None
        out = verdict(_phases(state, adj, stats, restart, schedule, max_phases, sweep, unsettled=unsettled))
    else:
        raise ValueError(f"unknown method {method}")
    if min_paths == 1:
        out = out.withColumn("keep", F.col("status") != "floating")
    if keep_grounded:
        g = mesh.ground.select("vid", F.lit(True).alias("_g")).distinct()
        out = out.join(g, "vid", "left").withColumn("keep", F.col("keep") | F.coalesce("_g", F.lit(False))).drop("_g")
    return out
