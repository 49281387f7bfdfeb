"""Connected components: local union-find in blocks, then alternating star contractions (published scheme).

The edges are dealt out by ranges of their lesser end, so neighbours in a mesh lie together; each task
joins what it holds, a bounded block of edges at a time, into stars.  What is left are links between the
roots of vertices that stand in several blocks (a vertex gathers a root for each block at most).  Few links
are joined in one task; on more, each round is two aggregations with map-side minima and two joins; rounds
grow with the logarithm of the graph, not with its diameter.  Hubs are safe: a hub's neighbours are only
ever reduced by ``min`` and joined, never gathered.  Whether a round changed anything is observed as its table is written.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from meshground.plans.shipping import ship
from meshground.plans.staging import dispose, staged

BLOCK = 1 << 20


def roots(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(vertex, least vertex of its component) of a graph held in memory."""
    vids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    return vids, vids[least_places(len(vids), at[: len(u)], at[len(u) :])]


def distinct(x: np.ndarray) -> np.ndarray:
    """Sorted different numbers; by a sort, which is several times faster here than ``np.unique``."""
    x = np.sort(x)
    return x[np.append(True, x[1:] != x[:-1])] if len(x) else x


def least_places(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least place of each place's component, for edges between places below ``n``."""
    root = np.arange(n)
    while True:
        x, y = root[a], root[b]
        live = x != y
        if not live.any():
            return root
        a, b, x, y = a[live], b[live], x[live], y[live]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while True:
            up = root[root]
            if np.array_equal(up, root):
                break
            root = up


def _joined(edges: DataFrame) -> DataFrame:
    """Edges (u, v), v <= u, of stars with the same components as those of a block; loops name vertices."""

    def run(batches):
        def stars(us, vs):
            vid, root = roots(np.concatenate(us), np.concatenate(vs))
            for i in range(0, len(vid), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(vid[i : i + 100_000]), pa.array(root[i : i + 100_000])], ["u", "v"])

        us, vs, held = [], [], 0
        for batch in batches:
            us.append(batch.column("u").to_numpy())
            vs.append(batch.column("v").to_numpy())
            held += batch.num_rows
            if held >= BLOCK:
                yield from stars(us, vs)
                us, vs, held = [], [], 0
        if held:
            yield from stars(us, vs)

    ship(edges.sparkSession)
    return edges.mapInArrow(run, "u long, v long")


def _written(edges: DataFrame) -> tuple[DataFrame, tuple]:
    """The staged edges, with their number and an order-free checksum from the same job."""
    seen = Observation()
    out = staged(edges.observe(seen, F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")), "cc")
    return out, (seen.get["n"], seen.get["h"])


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, F.col("u") == F.col("k")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(least.select(F.col("u").alias("k"), "m"), F.col("u") == F.col("k")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
    return moved.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Edges ``(u, v)`` to ``(vid, comp)``: every end with the smallest id of its component.

    Self loops only name a vertex; null ends are dropped; an empty input gives no rows.
    """
    clean = edges.where("u is not null and v is not null").select(F.greatest("u", "v").cast("long").alias("u"), F.least("u", "v").cast("long").alias("v"))
    first = staged(_joined(clean.repartitionByRange("v", "u")), "cc")
    # a vertex has a star's root for each block that it is in; roots of one vertex belong together
    least = staged(first.groupBy("u").agg(F.min("v").alias("m"), F.collect_set("v").alias("r")).select("u", "m", F.when(F.size("r") > 1, F.col("r")).alias("r")), "cc")
    dispose(first)
    links = staged(least.where("r is not null").select(F.explode("r").alias("u"), F.col("m").alias("v")).where("u <> v").distinct(), "cc")
    joined = _settled(links, max_rounds)
    out = least.select(F.col("u").alias("vid"), "m").join(joined.select(F.col("u").alias("m"), F.col("v").alias("c")), "m", "left")
    return out.select("vid", F.coalesce("c", "m").alias("comp"))


def _settled(links: DataFrame, max_rounds: int) -> DataFrame:
    """Stars (u, v) of the components of edges (u, v), v < u; few edges are joined in one task, more by rounds."""
    if links.count() <= BLOCK:
        return staged(_joined(links.repartition(1)), "cc").where("u <> v")
    cur, before = _written(links)
    for _ in range(max_rounds):
        nxt, after = _written(_small_star(_large_star(cur)))
        dispose(cur)
        cur = nxt
        if after == before:
            return cur
        before = after
    raise RuntimeError("components did not settle")
