"""What the detector is compared with, and reports on its verdicts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshground.operators.components import components
from meshground.operators.detect import detect
from meshground.operators.mesh import both_ways
from meshground.plans.staging import staged
from meshground.sources.tables import Mesh


def component_ids(mesh: Mesh) -> DataFrame:
    """(vid, comp), isolated vertices included."""
    c = components(mesh.edges)
    return mesh.vertices.select("vid").join(c, "vid", "left").select("vid", F.coalesce("comp", "vid").alias("comp"))


def components_only(mesh: Mesh) -> DataFrame:
    """(vid, keep): drops only what has no route to ground at all."""
    c = staged(component_ids(mesh), "comp")
    held = c.join(mesh.ground, "vid", "left_semi").select("comp", F.lit(True).alias("keep")).distinct()
    return c.join(held, "comp", "left").select("vid", F.coalesce("keep", F.lit(False)).alias("keep"))


def removal_bruteforce(mesh: Mesh, limit: int = 5000) -> DataFrame:
    """(vid, keep) by taking away every vertex in turn; a mesh of more than ``limit`` vertices is refused.

    Reach is kept for all removed vertices at once, as pairs (removed, reached); each round joins the
    new pairs with the edges.  A grounded vertex is kept if its component has another one.
    """
    v = staged(mesh.vertices.select("vid").distinct(), "vertices")
    n = v.count()
    if n > limit:
        raise ValueError(f"removal in turn is for meshes of at most {limit} vertices")
    adj = staged(both_ways(mesh.edges), "adj")
    s = v.select(F.col("vid").alias("s"))
    ground = mesh.ground.select("vid").distinct()
    seen = front = staged(s.join(ground, s["s"] != ground["vid"]).select("s", "vid"), "reach")
    while True:  # every round reaches a pair for the first time, so there are at most n of them
        step = front.join(adj, "vid").where("nbr <> s").select("s", F.col("nbr").alias("vid")).distinct()
        front = staged(step.join(seen, ["s", "vid"], "left_anti"), "reach")
        if front.isEmpty():
            break
        seen = seen.unionByName(front)
    free = seen.groupBy("vid").count().where(f"count = {n - 1}").select("vid").join(ground, "vid", "left_anti")
    c = component_ids(mesh)
    two = c.join(ground, "vid", "left_semi").groupBy("comp").count().where("count > 1").select("comp")
    pair = c.join(two, "comp", "left_semi").join(ground, "vid", "left_semi").select("vid")
    keep = free.union(pair).withColumn("k", F.lit(True))
    return v.join(keep, "vid", "left").select("vid", F.coalesce("k", F.lit(False)).alias("keep"))


def compare_verdicts(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: vertices, agreement, and removals of ``a`` against those of ``b`` (tp, fp, fn)."""
    j = a.select("vid", F.col("keep").alias("ka")).join(b.select("vid", F.col("keep").alias("kb")), "vid", "full")
    c = lambda x: F.count_if(F.expr(x)).alias
    return j.agg(
        F.count(F.lit(1)).alias("vertices"), c("ka <=> kb")("agree"), c("not ka and not kb")("tp"), c("not ka and coalesce(kb, true)")("fp"), c("coalesce(ka, true) and not kb")("fn"),
    )


def missed_by_components(mesh: Mesh) -> DataFrame:
    """(removed, floating, missed): what a floating-only baseline leaves in."""
    d = detect(mesh)
    return d.agg(F.count_if(~F.col("keep")).alias("removed"), F.count_if(F.col("status") == "floating").alias("floating"), F.count_if(F.col("status") == "hinged").alias("missed"))


def mesh_inventory(mesh: Mesh, verdict: DataFrame, cand: DataFrame) -> DataFrame:
    """(vertices, elements, edges, grounded, potential, removed) in one row."""
    n = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    out = n(mesh.vertices, "vertices").crossJoin(n(mesh.edges, "edges")).crossJoin(n(mesh.ground, "grounded")).crossJoin(n(cand, "potential"))
    out = out.crossJoin(verdict.agg(F.count_if(~F.col("keep")).alias("removed")))
    return out.crossJoin(n(mesh.elements, "elements")) if mesh.elements is not None else out


def feature_report(mesh: Mesh, verdict: DataFrame) -> DataFrame:
    """(feature, status, gateway, size, and min_x, max_x, min_y, max_y where vertices have coordinates).

    A feature is a connected group of removed vertices of one status and gateway, named by its least vertex.
    """
    gone = staged(verdict.where("not keep").select("vid", "status", "gateway"), "gone")
    a = gone.select(F.col("vid").alias("u"), F.col("status").alias("su"), F.col("gateway").alias("gu"))
    b = gone.select(F.col("vid").alias("v"), F.col("status").alias("sv"), F.col("gateway").alias("gv"))
    inner = mesh.edges.select("u", "v").join(a, "u").join(b, "v").where("su = sv and gu <=> gv").select("u", "v")
    g = gone.join(components(inner), "vid", "left").withColumn("feature", F.coalesce("comp", "vid"))
    box = []
    if {"x", "y"} <= set(mesh.vertices.columns):
        g = g.join(mesh.vertices.select("vid", "x", "y"), "vid")
        box = [f(c).alias(f"{name}_{c}") for c in ("x", "y") for name, f in (("min", F.min), ("max", F.max))]
    return g.groupBy("feature", "status", "gateway").agg(F.count(F.lit(1)).alias("size"), *box)


def gateways(verdict: DataFrame) -> DataFrame:
    """(gateway, hanging): hinge vertices with the number of vertices that hang from each."""
    return verdict.where("status = 'hinged'").groupBy("gateway").agg(F.count(F.lit(1)).alias("hanging"))


def partition_quality(edges: DataFrame, owner: DataFrame) -> DataFrame:
    """(parts, cut_edges, ghosts, most_owned, mean_owned) in one row."""
    o = lambda c: owner.select(F.col("vid").alias(c), F.col("part").alias(f"p{c}"))
    e = edges.select("u", "v").join(o("u"), "u").join(o("v"), "v").where("pu <> pv")
    ghost = e.select(F.col("pu").alias("p"), F.col("v").alias("x")).union(e.select("pv", "u")).distinct().agg(F.count(F.lit(1)).alias("ghosts"))
    size = owner.groupBy("part").count().agg(F.count(F.lit(1)).alias("parts"), F.max("count").alias("most_owned"), F.avg("count").alias("mean_owned"))
    return e.agg(F.count(F.lit(1)).alias("cut_edges")).crossJoin(ghost).crossJoin(size)


def static_once(steps: DataFrame, verdicts: DataFrame) -> DataFrame:
    """(step, removed, seen_first): removals of each step, and those already removed in the first."""
    first = steps.agg(F.min("step").alias("first"))
    v = verdicts.where("not keep")
    early = v.join(first, F.col("step") == F.col("first")).select(F.col("vid").alias("_v"))
    return v.join(early, F.col("vid") == F.col("_v"), "left").groupBy("step").agg(F.count(F.lit(1)).alias("removed"), F.count("_v").alias("seen_first"))
