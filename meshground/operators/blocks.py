"""Blocks, cut vertices and bridges of general graphs by spanning forest and an auxiliary graph.

Steps, all as joins and aggregations: components; a breadth-first forest by levels; subtree sizes and
preorder numbers by levels; the least and greatest number each subtree reaches by one non-tree
edge; an auxiliary graph on tree edges (named by their lower end), whose components are the blocks.
Rounds grow with the depth of the forest, so a graph of few enough edges is worked off on one machine.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meshground.operators import serial
from meshground.operators.components import components
from meshground.operators.mesh import both_ways
from meshground.plans.shipping import ship
from meshground.plans.staging import staged


LOCAL_EDGES = 2_000_000


def _forest(edges: DataFrame, adj: DataFrame) -> tuple[DataFrame, int]:
    """(vid, parent, level): a breadth-first forest rooted at the least vertex of each component."""
    roots = components(edges.select("u", "v")).where("vid = comp").select("vid", F.lit(None).cast("long").alias("parent"), F.lit(0).alias("level"))
    tree = front = staged(roots, "level")
    level = 0
    while True:
        level += 1
        reach = front.select(F.col("vid").alias("parent")).join(adj.withColumnRenamed("vid", "parent"), "parent").groupBy("nbr").agg(F.min("parent").alias("parent"))
        front = staged(reach.withColumnRenamed("nbr", "vid").join(tree, "vid", "left_anti").select("vid", "parent", F.lit(level).alias("level")), "level")
        if front.isEmpty():
            return staged(tree, "forest"), level - 1
        tree = tree.unionByName(front)


def _blocks_in_memory(e: DataFrame) -> DataFrame:
    """Blocks of a counted graph by one depth-first walk; the id is the least place of the block's edges in (u, v) order."""
    held = e.orderBy("u", "v").toArrow()
    number = serial.blocks(held["u"].to_numpy(), held["v"].to_numpy()) if held.num_rows else np.zeros(0, np.int64)
    _, first, inverse = np.unique(number, return_index=True, return_inverse=True)
    return e.sparkSession.createDataFrame(pa.table({"u": held["u"], "v": held["v"], "block_id": first[inverse].astype(np.int64)}), "u long, v long, block_id long")


def biconnect(edges: DataFrame, local_limit: int = LOCAL_EDGES) -> DataFrame:
    """(u, v, block_id) of every edge of a simple graph.

    At most ``local_limit`` edges are counted first and then worked off on one machine; larger graphs go by rounds,
    where the id is the least lower end of a tree edge in the block.
    """
    e = staged(edges.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).where("u <> v").distinct(), "simple")
    if e.count() <= local_limit:
        return _blocks_in_memory(e)
    adj = staged(both_ways(e), "adj")
    tree, depth = _forest(e, adj)
    size = staged(tree.where(f"level = {depth}").select("vid", "parent", F.lit(1).cast("long").alias("size")), "size")
    sizes = size
    for lv in range(depth - 1, -1, -1):
        below = size.groupBy(F.col("parent").alias("vid")).agg(F.sum("size").alias("s"))
        size = staged(tree.where(f"level = {lv}").join(below, "vid", "left").select("vid", "parent", (F.coalesce("s", F.lit(0)) + 1).alias("size")), "size")
        sizes = sizes.unionByName(size)
    sizes = staged(sizes, "sizes")
    # preorder: a child starts after its parent and its smaller siblings' subtrees
    order = Window.partitionBy("parent").orderBy("vid").rowsBetween(Window.unboundedPreceding, -1)
    shift = sizes.where("parent is not null").withColumn("before", F.coalesce(F.sum("size").over(order), F.lit(0)))
    roots = sizes.where("parent is null").groupBy().agg(F.count(F.lit(1)).alias("n")).first()["n"]
    base = sizes.where("parent is null").select("vid", "size")
    pre = staged(base.select("vid", F.lit(0).cast("long").alias("pre"), F.col("vid").alias("root")), "pre")
    allpre, front = pre, pre
    shift = staged(shift.select("vid", "parent", "before", "size"), "shift")
    for _ in range(depth):
        front = staged(
            front.select(F.col("vid").alias("parent"), F.col("pre").alias("pp"), "root").join(shift, "parent").select("vid", (F.col("pp") + 1 + F.col("before")).alias("pre"), "root"), "pre"
        )
        allpre = allpre.unionByName(front)
    del roots
    num = staged(allpre.join(sizes, "vid").select("vid", "parent", "pre", "size", "root"), "numbers")
    nt = e.join(tree.where("parent is not null").select(F.least("vid", "parent").alias("u"), F.greatest("vid", "parent").alias("v")), ["u", "v"], "left_anti")
    at = lambda c: num.select(F.col("vid").alias(c), F.col("pre").alias(f"p{c}"), F.col("size").alias(f"s{c}"))
    nt = staged(nt.join(at("u"), "u").join(at("v"), "v"), "nontree")
    own = nt.select(F.col("u").alias("vid"), F.col("pv").alias("r")).union(nt.select(F.col("v").alias("vid"), F.col("pu").alias("r")))
    own = own.groupBy("vid").agg(F.min("r").alias("lo"), F.max("r").alias("hi"))
    here = staged(num.join(own, "vid", "left").select("vid", "parent", "root", "pre", "size", F.least("pre", "lo").alias("lo"), F.greatest("pre", "hi").alias("hi")), "reach")
    lv = tree.select("vid", "level")
    up = here.join(lv, "vid").where(f"level = {depth}").select("vid", "parent", "lo", "hi")
    low = up = staged(up, "low")
    for k in range(depth - 1, -1, -1):
        below = up.groupBy(F.col("parent").alias("vid")).agg(F.min("lo").alias("cl"), F.max("hi").alias("ch"))
        up = staged(here.join(lv.where(f"level = {k}"), "vid").join(below, "vid", "left").select("vid", "parent", F.least("lo", "cl").alias("lo"), F.greatest("hi", "ch").alias("hi")), "low")
        low = low.unionByName(up)
    low = staged(low.select("vid", "lo", "hi").join(here.select("vid", "parent", "pre", "size", "root"), "vid"), "lows")
    # auxiliary edges between tree edges, each named by its lower end
    apart = nt.where("not (pv >= pu and pv < pu + su) and not (pu >= pv and pu < pv + sv)").select(F.col("u").alias("u"), F.col("v").alias("v"))
    par = num.select(F.col("vid").alias("parent"), F.col("pre").alias("pp"), F.col("size").alias("ps"), F.col("parent").alias("grand"))
    leaves = low.where("parent is not null").join(par, "parent").where("grand is not null and (lo < pp or hi >= pp + ps)").select(F.col("vid").alias("u"), F.col("parent").alias("v"))
    solo = low.where("parent is not null").select(F.col("vid").alias("u"), F.col("vid").alias("v"))
    comp = staged(components(apart.unionByName(leaves).unionByName(solo)), "blocks")
    edge_of = tree.where("parent is not null").select(F.least("vid", "parent").alias("u"), F.greatest("vid", "parent").alias("v"), F.col("vid").alias("low"))
    deep = nt.select("u", "v", F.when(F.col("pu") > F.col("pv"), F.col("u")).otherwise(F.col("v")).alias("low"))
    return edge_of.unionByName(deep).join(comp, F.col("low") == F.col("vid")).select("u", "v", F.col("comp").alias("block_id"))


def cut_vertices(edges: DataFrame, local_limit: int = LOCAL_EDGES) -> DataFrame:
    """Vertices of two or more blocks."""
    b = staged(biconnect(edges, local_limit), "blocks")
    ends = b.select(F.explode(F.array("u", "v")).alias("vid"), "block_id").distinct()
    return ends.groupBy("vid").count().where("count > 1").select("vid")


def bridges(edges: DataFrame, local_limit: int = LOCAL_EDGES) -> DataFrame:
    """Edges that are a block by themselves."""
    b = staged(biconnect(edges, local_limit), "blocks")
    one = b.groupBy("block_id").count().where("count = 1").select("block_id")
    return b.join(one, "block_id", "left_semi").select("u", "v")


def rooted_verdict(vertices: DataFrame, edges: DataFrame, ground: DataFrame, root: int = -1, local_limit: int = LOCAL_EDGES) -> DataFrame:
    """(vid, keep): members of the blocks of three or more vertices that contain an added root."""
    star = ground.select(F.lit(root).cast("long").alias("u"), F.col("vid").alias("v")).distinct()
    b = staged(biconnect(edges.select("u", "v").unionByName(star), local_limit), "rooted")
    mine = b.where(F.col("u") == root).select("block_id").distinct()
    kept = b.join(mine, "block_id", "left_semi").select("block_id", F.explode(F.array("u", "v")).alias("vid")).distinct()
    big = kept.groupBy("block_id").count().where("count > 2").select("block_id")
    k = kept.join(big, "block_id", "left_semi").select("vid").distinct().withColumn("k", F.lit(True))
    return vertices.select("vid").join(k, "vid", "left").select("vid", F.coalesce("k", F.lit(False)).alias("keep"))


def _cuts(u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Vertices of two or more blocks, of a graph held in memory."""
    if not len(u):
        return u
    b = serial.blocks(u, v)
    ends = np.unique(np.stack([np.concatenate([u, v]), np.concatenate([b, b])]), axis=1)[0]
    at, n = np.unique(ends, return_counts=True)
    return at[n > 1]


def separation_pairs(edges: DataFrame, limit: int = 20_000) -> DataFrame:
    """(s, t), s < t: vertices that cut their component together while neither does alone.

    Experimental: one linear pass for each vertex over the whole graph, which every worker holds, so
    a graph of more than ``limit`` edges is refused.  Loops and repeated edges are ignored.
    """
    spark = edges.sparkSession
    e = staged(edges.select(F.least("u", "v").cast("long").alias("u"), F.greatest("u", "v").cast("long").alias("v")).where("u <> v").distinct(), "simple")
    if e.count() > limit:
        raise ValueError(f"separation pairs are for graphs of at most {limit} edges")
    ship(spark)
    held = e.toArrow()
    u, v = held["u"].to_numpy(), held["v"].to_numpy()
    shared = spark.sparkContext.broadcast((u, v, _cuts(u, v)))

    def run(batches):
        u, v, alone = shared.value
        for batch in batches:
            for s in np.setdiff1d(batch.column("s").to_numpy(), alone):
                rest = (u != s) & (v != s)
                t = np.setdiff1d(_cuts(u[rest], v[rest]), alone)
                t = t[t > s]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(t), s)), pa.array(t)], ["s", "t"])

    ids = e.select(F.explode(F.array("u", "v")).alias("s")).distinct().repartition(spark.sparkContext.defaultParallelism, "s")
    return ids.mapInArrow(run, "s long, t long")
