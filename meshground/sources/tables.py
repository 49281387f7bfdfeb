"""Meshes and graphs carried by the given tables, each over all rows of its tables.

A row marks a lattice cell; a marked cell is one quad with corners (x, y), (x+1, y), (x+1, y+1),
(x, y+1); a vertex id is y * stride + x.  A cell is grounded if one of its rows is, a vertex if it
touches a grounded cell.  Steps of an evolving mesh are parts of one graph: the step stands above
the bits of y, so one run of a method serves all steps.

Vertices of graphs are named by row keys or by hashes of texts, with the kind of vertex in the lowest three
bits, so that no two kinds can meet; texts of equal hash are compared by a second one.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meshground.operators.mesh import mesh_to_graph
from meshground.plans.staging import staged

#: Widths of a lattice row: that of hand meshes, and that of all meshes of tables.
STRIDE, WIDE = 1000, 1 << 20
#: Vertex ids of one step; lattices have fewer than 2**20 rows and columns.
STEP = 1 << 40


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class Mesh:
    """Elements, vertices, edges with element counts, and grounded vertices."""

    elements: DataFrame | None
    vertices: DataFrame
    edges: DataFrame
    ground: DataFrame


def quads(cells: DataFrame, stride: int = STRIDE, triangles: bool = False) -> tuple[DataFrame, DataFrame]:
    """(elements, ground) of cells (x, y, g); triangles split each quad along an alternating diagonal."""
    one = cells.groupBy("x", "y").agg(F.max(F.col("g").cast("int")).alias("g"))
    at = lambda dx, dy: ((F.col("y") + dy) * stride + F.col("x") + dx).cast("long")
    a, b, c, d = at(0, 0), at(1, 0), at(1, 1), at(0, 1)
    ground = one.where("g = 1").select(F.explode(F.array(a, b, c, d)).alias("vid")).distinct()
    if not triangles:
        return one.select(a.alias("eid"), F.array(a, b, c, d).alias("ring")), ground
    even = (F.col("x") + F.col("y")) % 2 == 0
    two = F.when(even, F.array(F.array(a, b, c), F.array(a, c, d))).otherwise(F.array(F.array(a, b, d), F.array(b, c, d)))
    rows = one.select(a.alias("q"), F.posexplode(two).alias("k", "ring"))
    return rows.select((F.col("q") * 2 + F.col("k")).alias("eid"), "ring"), ground


def mesh_of(cells: DataFrame, stride: int = STRIDE, triangles: bool = False) -> Mesh:
    """The mesh of cells (x, y, g), or (step, x, y, g); vertices come with their coordinates."""
    if "step" in cells.columns:
        cells, stride = stepped(cells), WIDE
    elements, ground = quads(cells, stride, triangles)
    vertices, edges = mesh_to_graph(elements)
    return Mesh(elements, with_places(vertices, stride), edges, ground)


def with_places(vertices: DataFrame, stride: int) -> DataFrame:
    return vertices.select("vid", (F.col("vid") % stride).alias("x"), F.floor(F.col("vid") / stride).alias("y"))


def settled(mesh: Mesh) -> Mesh:
    """The same mesh as written tables, for callers that read it several times."""
    kept = {k: staged(v, k) for k in ("elements", "vertices", "edges", "ground") if (v := getattr(mesh, k)) is not None}
    return replace(mesh, **kept)


def stepped(cells: DataFrame) -> DataFrame:
    """Cells (step, x, y, g) with the step above the bits of y, for the stride ``WIDE``."""
    return cells.select("x", (F.col("y") + F.col("step").cast("long") * (STEP // WIDE)).alias("y"), "g")


def _cells(df: DataFrame, x: Column, y: Column, g: Column) -> DataFrame:
    return df.select(x.cast("long").alias("x"), y.cast("long").alias("y"), g.alias("g"))


def _step_cells(df: DataFrame, step: Column, x: Column, y: Column, g: Column) -> DataFrame:
    return df.select(step.cast("int").alias("step"), x.cast("long").alias("x"), y.cast("long").alias("y"), g.alias("g"))


def tide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(step, x, y, g): line items by quantity, tax and discount, a step for each quarter of shipping since 1992."""
    df = load(spark, sf_dir, "lineitem")
    y = F.round(F.col("l_tax") * 100) * 11 + F.round(F.col("l_discount") * 100)
    quarter = (F.year("l_shipdate") - 1992) * 4 + F.quarter("l_shipdate") - 1
    return _step_cells(df, quarter, F.col("l_quantity").cast("int"), y, F.expr("l_returnflag = 'R' and l_linestatus = 'F' and l_discount > 0.05"))


def pulse(spark: SparkSession, sf_dir: str, modulus: int = 50, value: float = 100) -> DataFrame:
    """(step, x, y, g): events by user and by the number in their properties, a step for each week of 2024."""
    df = load(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("long")
    week = F.floor(F.datediff("ts", F.lit("2024-01-01").cast("date")) / 7)
    return _step_cells(df, week, F.col("user_id") % modulus, k % modulus, (F.col("event_type") == "signup") & (F.col("value") > value))


def binned(rows: DataFrame, side: int) -> DataFrame:
    """(x, y, g): cells of rows (x, y, g) on a square lattice, where at least nine tenths of the mean number fall.

    Such a cell is grounded if it has as many grounded rows as the mean of all cells, and one at least.
    """
    cell = rows.groupBy("x", "y").agg(F.count(F.lit(1)).alias("n"), F.count_if("g").alias("k"))
    every = rows.agg(F.count(F.lit(1)).alias("all_n"), F.count_if("g").alias("all_k"))
    full = cell.join(F.broadcast(every)).where(10 * F.col("n") * side * side >= 9 * F.col("all_n"))
    return full.select("x", "y", ((F.col("k") > 0) & (F.col("k") * side * side >= F.col("all_k"))).alias("g"))


def coarse(spark: SparkSession, sf_dir: str, side: int = 20) -> DataFrame:
    """Cells of all events binned on a small lattice: the mesh for methods whose rounds grow with the diameter."""
    df = load(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("long")
    return binned(_cells(df, F.col("user_id") % side, k % side, (F.col("event_type") == "signup") & (F.col("value") > 100)), side)


def ladder_side(orders: int, rung: int) -> int:
    """Columns of a rung; the number of cells falls to a quarter from rung to rung."""
    return max(4, int((4 * orders / 1.2) ** 0.5) >> rung)


def ladder(spark: SparkSession, sf_dir: str, rung: int, orders: int | None = None) -> DataFrame:
    """Cells of all line items by order and part, at one of several resolutions, written; rung 0 is the finest."""
    if orders is None:
        orders = load(spark, sf_dir, "orders").count()
    side = ladder_side(orders, rung)
    df = load(spark, sf_dir, "lineitem")
    return staged(binned(_cells(df, (F.col("l_orderkey") * 7 + F.col("l_linenumber")) % side, F.col("l_partkey") % side, F.col("l_returnflag") == "R"), side), "cells")


def scatter(spark: SparkSession, sf_dir: str, buckets: int = 40) -> DataFrame:
    """Cells of embeddings by their first two coordinates."""
    df = load(spark, sf_dir, "embeddings")
    at = lambda i: F.least(F.lit(buckets - 1), F.greatest(F.lit(0), F.floor((F.col("embedding")[i].cast("double") + 1) * buckets / 2)))
    return _cells(df, at(0), at(1), F.col("label") < 2)


def ledger(spark: SparkSession, sf_dir: str, width: int = 60) -> DataFrame:
    """Cells of orders by customer and month, grounded where finished."""
    df = load(spark, sf_dir, "orders")
    month = (F.year("o_orderdate") - 1992) * 12 + F.month("o_orderdate") - 1
    return _cells(df, F.col("o_custkey") % width, month, (F.col("o_orderstatus") == "F") & (F.col("o_orderkey") % 7 == 0))


# Kinds of vertices in the lowest bits of their ids.
REGION, NATION, SUPPLIER, CUSTOMER, PART, PAGE, TEXT, DOCUMENT = range(8)


def key(column: str | Column, kind: int) -> Column:
    """The vertex of a row key (below 2**60)."""
    c = F.col(column) if isinstance(column, str) else column
    return c.cast("long") * 8 + kind


def text_key(column: str | Column, kind: int = TEXT) -> Column:
    """The vertex of a text: 60 bits of its digest; ``text_rest`` has the other bits."""
    return F.conv(F.substring(F.md5(column), 1, 15), 16, 10).cast("long") * 8 + kind


def text_rest(column: str | Column) -> Column:
    return F.substring(F.md5(column), 16, 17)


def shared_texts(rows: DataFrame) -> DataFrame:
    """(u, v): owners u and text vertices v of rows (u, t), for texts that several owners share.

    Raises if two different texts have the same vertex.
    """
    e = staged(rows.where("t is not null").select("u", text_key("t").alias("v"), text_rest("t").alias("rest")).distinct(), "texts")
    by = e.groupBy("v").agg(F.count_distinct("u").alias("n"), F.min("rest").alias("lo"), F.max("rest").alias("hi"))
    by = staged(by.where("n > 1"), "shared")
    if not by.where("lo <> hi").isEmpty():
        raise ValueError("two different texts have the same vertex id")
    return e.select("u", "v").join(by.select("v"), "v", "left_semi").select("u", "v")


def _graph(edges: DataFrame, ground: DataFrame) -> Mesh:
    e = edges.where("u <> v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct().withColumn("n_elem", F.lit(1))
    v = e.select(F.explode(F.array("u", "v")).alias("vid")).distinct()
    return Mesh(None, v, e, ground.select("vid").distinct().join(v, "vid", "left_semi"))


def _region_suppliers(spark: SparkSession, sf_dir: str, region: int) -> DataFrame:
    nations = load(spark, sf_dir, "nation").where(F.col("n_regionkey") == region).select(F.col("n_nationkey").alias("s_nationkey"))
    return load(spark, sf_dir, "supplier").join(F.broadcast(nations), "s_nationkey", "left_semi").select(key("s_suppkey", SUPPLIER).alias("vid"))


def supply(spark: SparkSession, sf_dir: str, region: int = 1) -> Mesh:
    """Parts and their suppliers, a step for each year of shipping, grounded at the suppliers of one region."""
    year = (F.year("l_shipdate") - 1992).cast("long") * F.lit(1 << 50)
    df = load(spark, sf_dir, "lineitem")
    e = staged(df.select((year + key("l_partkey", PART)).alias("u"), (year + key("l_suppkey", SUPPLIER)).alias("v")).distinct(), "supply")
    held = _region_suppliers(spark, sf_dir, region)
    ground = e.select("v").distinct().join(held, F.col("v") % F.lit(1 << 50) == F.col("vid"), "left_semi").select(F.col("v").alias("vid"))
    return _graph(e, ground)


def trade(spark: SparkSession, sf_dir: str, region: int = 1) -> Mesh:
    """Customers and the suppliers they bought from."""
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    df = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey").join(o, "l_orderkey")
    return _graph(df.select(key("o_custkey", CUSTOMER).alias("u"), key("l_suppkey", SUPPLIER).alias("v")), _region_suppliers(spark, sf_dir, region))


def org(spark: SparkSession, sf_dir: str) -> Mesh:
    """The tree of regions, nations, suppliers and customers, grounded at regions."""
    n, s, c = (load(spark, sf_dir, t) for t in ("nation", "supplier", "customer"))
    pair = lambda df, a, ka, b, kb: df.select(key(a, ka).alias("u"), key(b, kb).alias("v"))
    e = pair(n, "n_nationkey", NATION, "n_regionkey", REGION).union(pair(s, "s_suppkey", SUPPLIER, "s_nationkey", NATION)).union(pair(c, "c_custkey", CUSTOMER, "c_nationkey", NATION))
    return _graph(e, load(spark, sf_dir, "region").select(key("r_regionkey", REGION).alias("vid")))


def weblinks(spark: SparkSession, sf_dir: str) -> Mesh:
    """Pages and the targets they link to (a page where one has that address), grounded at every tenth page."""
    pages = load(spark, sf_dir, "pages").select("page_id", "url", "html")
    href = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("to"))
    ids = pages.groupBy("url").agg(key(F.min("page_id"), PAGE).alias("v"))
    e = href.join(ids, href["to"] == ids["url"], "left").select(key("page_id", PAGE).alias("u"), F.coalesce("v", text_key("to")).alias("v"))
    return _graph(e, pages.where("page_id % 10 = 0").select(key("page_id", PAGE).alias("vid")))


def dupgraph(spark: SparkSession, sf_dir: str) -> Mesh:
    """Documents and the lines they share with others or with benchmark items, grounded at good documents."""
    rows = load(spark, sf_dir, "documents").select(key("doc_id", DOCUMENT).alias("u"), "text")
    rows = rows.unionByName(load(spark, sf_dir, "benchmark").select(key("item_id", PART).alias("u"), "text"))
    lines = rows.select("u", F.explode(F.split("text", "\n")).alias("t")).where(F.col("t").rlike(r"[^\x20\x09-\x0D]"))
    good = load(spark, sf_dir, "labels").where("quality = 1").select(key("doc_id", DOCUMENT).alias("vid"))
    return _graph(shared_texts(lines), good)


#: Turns of one conversation have ids of their own below this.
TURNS = 1 << 20


def threads(spark: SparkSession, sf_dir: str) -> Mesh:
    """Turns of conversations in chains, turns of equal text joined, grounded at opening user turns."""
    c = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", F.col("text").alias("t"), key(F.col("conv_id") * TURNS + F.col("turn"), PAGE).alias("u"))
    chain = c.select("u", (F.col("u") + 8).alias("v")).join(c.select(F.col("u").alias("v")), "v", "left_semi")
    return _graph(chain.select("u", "v").unionByName(shared_texts(c.select("u", "t"))), c.where("turn = 0 and role = 'user'").select(F.col("u").alias("vid")))


def synth(spark: SparkSession, side: int = 20, n_complex: int = 2, complex_len: int = 3, n_degen: int = 3, degen_len: int = 2, ground_frac: float = 0.3, seed: int = 42, chain: int = 0, one_ground: bool = False) -> tuple[DataFrame, DataFrame]:
    """(cells, truth): a square block, strips that return to its rim, and strips that touch it once.

    Cells come from ranges and arithmetic (stride ``WIDE``).  Complex strips leave the top rim and come
    back to it; a degenerate strip hangs from the corner of one cell below the bottom rim and is never
    grounded; ``chain`` cells follow it corner to corner.  ``truth`` holds the vertices of those strips
    alone.  With ``one_ground`` a single vertex is grounded, and ``truth`` is meaningless.  Strips that don't fit the side are refused.
    """
    if n_complex * (complex_len + 3) > side + 1 or n_degen * (chain + 3) > side + chain + 2:
        raise ValueError(f"{n_complex} strips of {complex_len} cells and {n_degen} hanging strips don't fit a side of {side}")
    base, top, width = degen_len + chain + 3, side + degen_len + chain + 3, complex_len + 2
    block = spark.range(side * side).select((F.col("id") % side).alias("x"), (F.floor(F.col("id") / side) + base).alias("y"), F.lit(0).alias("kind"))
    k, i = F.floor(F.col("id") / (complex_len + 4)), F.col("id") % (complex_len + 4)
    x = k * (width + 1) + F.when(i == 0, 0).when(i == 1, width - 1).otherwise(i - 2)
    arch = spark.range(n_complex * (complex_len + 4)).select(x.alias("x"), F.when(i < 2, top).otherwise(top + 1).alias("y"), F.lit(1).alias("kind"))
    gap = chain + 3
    foot = spark.range(n_degen).select((F.col("id") * gap).alias("x"), F.lit(base - 1).alias("y"), F.lit(0).alias("kind"))
    k, j = F.floor(F.col("id") / (degen_len + chain)), F.col("id") % (degen_len + chain)
    x = k * gap + 1 + F.greatest(F.lit(0), j - degen_len + 1)
    strip = spark.range(n_degen * (degen_len + chain)).select(x.alias("x"), (base - 2 - j).alias("y"), F.lit(2).alias("kind"))
    cells = block.union(arch).union(foot).union(strip)
    if one_ground:
        g = (F.col("x") == side // 2) & (F.col("y") == base + side // 2)
    else:
        g = (F.col("kind") < 2) & (F.pmod(F.xxhash64("x", "y", F.lit(seed)), F.lit(1_000_000)) < int(ground_frac * 1_000_000))
    cells = cells.select("x", "y", g.alias("g"), "kind")
    at = lambda dx, dy: ((F.col("y") + dy) * WIDE + F.col("x") + dx).cast("long")
    corners = cells.select("kind", F.explode(F.array(at(0, 0), at(1, 0), at(1, 1), at(0, 1))).alias("vid"))
    truth = corners.groupBy("vid").agg(F.min("kind").alias("k")).where("k = 2").select("vid")
    return cells.select("x", "y", "g"), truth
