"""From mesh elements to graphs: sides, boundary, candidates for cut vertices, cleaning, checks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def element_sides(elements: DataFrame) -> DataFrame:
    """(eid, u, v) with u < v for each side of each element ring."""
    n = F.size("ring")
    sides = F.transform(
        F.sequence(F.lit(0), n - 1),
        lambda i: F.struct(F.element_at("ring", (i + 1).cast("int")).alias("a"), F.element_at("ring", ((i + 1) % n + 1).cast("int")).alias("b")),
    )
    return elements.select("eid", F.explode(sides).alias("s")).select("eid", F.least("s.a", "s.b").alias("u"), F.greatest("s.a", "s.b").alias("v"))


def mesh_edges(elements: DataFrame) -> DataFrame:
    """(u, v, n_elem): undirected sides and how many elements own each; one aggregation."""
    return element_sides(elements.dropDuplicates(["eid"])).groupBy("u", "v").agg(F.count(F.lit(1)).cast("int").alias("n_elem"))


def mesh_to_graph(elements: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vertices, edges) of a mesh; a vertex of no element must be added by the caller."""
    return elements.select(F.explode("ring").alias("vid")).distinct(), mesh_edges(elements)


def boundary_edges(edges: DataFrame) -> DataFrame:
    """Sides of exactly one element."""
    return edges.where("n_elem = 1")


def both_ways(edges: DataFrame) -> DataFrame:
    """(vid, nbr) in both directions."""
    return edges.select(F.explode(F.array(F.struct(F.col("u").alias("vid"), F.col("v").alias("nbr")), F.struct(F.col("v").alias("vid"), F.col("u").alias("nbr")))).alias("e")).select("e.*")


def candidates(edges: DataFrame, mode: str = "boundary", given: DataFrame | None = None, check: bool = False) -> DataFrame:
    """(vid): a superset of the cut vertices.

    boundary: more than two boundary sides meet there (2D meshes); all: every vertex;
    exact: the cut vertices themselves; given: the caller's own, which ``check`` holds to the exact ones.
    """
    if mode == "boundary":
        return both_ways(boundary_edges(edges)).groupBy("vid").count().where("count > 2").select("vid")
    if mode == "all":
        return both_ways(edges).select("vid").distinct()
    if mode == "exact":
        from meshground.operators.blocks import cut_vertices

        return cut_vertices(edges)
    if mode == "given":
        if given is None:
            raise ValueError("mode 'given' needs the caller's candidates")
        own = given.select("vid").distinct()
        if check and not candidates(edges, "exact").join(own, "vid", "left_anti").isEmpty():
            raise ValueError("the given candidates leave out cut vertices")
        return own
    raise ValueError(f"unknown candidate mode {mode}")


def remove_degenerate(elements: DataFrame, verdict: DataFrame) -> DataFrame:
    """Elements none of whose vertices is removed."""
    gone = verdict.where("not keep").select("vid")
    hit = elements.select("eid", F.explode("ring").alias("vid")).join(gone, "vid", "left_semi").select("eid").distinct()
    return elements.join(hit, "eid", "left_anti")


def validate_mesh(elements: DataFrame) -> DataFrame:
    """(eid, u, v, problem): bad rings, repeated corners and sides of three or more elements."""
    shape = elements.where("ring is null or size(ring) not in (3, 4)").select("eid", F.lit(None).cast("long").alias("u"), F.lit(None).cast("long").alias("v"), F.lit("ring_size").alias("problem"))
    again = elements.where("size(ring) <> size(array_distinct(ring))").select("eid", F.lit(None).cast("long").alias("u"), F.lit(None).cast("long").alias("v"), F.lit("repeated_corner").alias("problem"))
    side = mesh_edges(elements.where("size(ring) in (3, 4)")).where("n_elem > 2").select(F.lit(None).cast("long").alias("eid"), "u", "v", F.lit("side_of_many").alias("problem"))
    return shape.unionByName(again).unionByName(side)


def fan_vertices(elements: DataFrame) -> DataFrame:
    """Vertices whose elements do not all hang together by sides: where a mesh isn't locally a sheet.

    Worked out from counts alone: at a vertex of k elements with s distinct sides, one fan has
    s - k = 1 (open) or 0 (closed); more means several fans.
    """
    touch = elements.select("eid", F.explode("ring").alias("vid")).groupBy("vid").agg(F.count(F.lit(1)).alias("k"))
    sides = both_ways(mesh_edges(elements)).groupBy("vid").agg(F.count(F.lit(1)).alias("s"))
    return touch.join(sides, "vid").where("s - k > 1").select("vid")
