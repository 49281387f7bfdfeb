"""Regions of a graph, block by block: vertices, edges, candidates and ground meet once, packed, by ranges of vertex ids.

A block holds about ``VERTICES`` vertices next to each other in id, so that neighbours in a mesh lie together;
an edge between two blocks goes to both.  Each block joins its own vertices that are no candidates into
regions, named by their least vertex, and says which regions are closed: those without an edge into another
block are final.  Only open regions and edges between blocks are left to joins, by their ends.
A block is held in memory, with all edges of its vertices.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshground.operators.components import distinct, least_places
from meshground.plans.shipping import ship

#: Vertices of a block, rows that a task holds before it deals them out, and ends looked at for the bounds of blocks.
VERTICES, HELD, LOOKED_AT = 1 << 17, 1 << 20, 200_000
#: Bytes of a written row: Parquet is read 4,096 rows at a time.
PIECE = 1 << 14
#: What the rows of a packed frame hold.
VERTEX, EDGE, CANDIDATE, GROUND, PLACES, LINK, HALF, OPEN, NODE, VERDICT = range(10)
PACKED = "part int, kind byte, data binary"


def pieces(cols: list[np.ndarray]) -> list[bytes]:
    """Columns of equal length, packed one behind the other, some rows at a time."""
    rows = PIECE // sum(c.itemsize for c in cols)
    return [b"".join(c[i : i + rows].tobytes() for c in cols) for i in range(0, len(cols[0]), rows)]


def packed(part: int, data: dict[int, list[bytes]]) -> pa.Table:
    rows = [(k, d) for k, some in data.items() for d in some]
    return pa.table([pa.array([part] * len(rows), pa.int32()), pa.array([k for k, _ in rows], pa.int8()), pa.array([d for _, d in rows], pa.binary())], ["part", "kind", "data"])


def bounds_of(edges: DataFrame, size: int) -> np.ndarray:
    """Least ids of all blocks but the first, from the ends of some edges; any bounds give right results."""
    want = min(size // VERTICES, 1 << 15)
    if not want:
        return np.zeros(0, np.int64)
    some = edges.sample(min(1.0, LOOKED_AT / size), 7).select(F.explode(F.array("u", "v")).alias("x")).where("x is not null").toArrow()
    ends = np.sort(some["x"].to_numpy())
    return np.unique(ends[np.arange(1, want) * len(ends) // want]).astype(np.int64) if len(ends) else np.zeros(0, np.int64)


def dealt(df: DataFrame, kind: int, bounds: np.ndarray) -> DataFrame:
    """Rows of longs (nulls are not allowed) as ``PACKED`` columns by the block of the first one; edges by those of both ends."""
    ship(df.sparkSession)
    names, limit = df.columns, HELD if len(bounds) else HELD >> 4

    def run(batches):
        def flush(held):
            cols = [np.concatenate(c) for c in zip(*held, strict=True)]
            part = np.searchsorted(bounds, cols[0], "right")
            if kind == EDGE:
                other = np.searchsorted(bounds, cols[1], "right")
                far = part != other
                part, cols = np.concatenate([part, other[far]]), [np.concatenate([c, c[far]]) for c in cols]
            order = np.argsort(part, kind="stable")
            part = part[order]
            at = np.append(np.flatnonzero(np.append(True, part[1:] != part[:-1])), len(part))
            cols = [c[order] for c in cols]
            data = [b"".join(c[i:j].tobytes() for c in cols) for i, j in zip(at[:-1], at[1:], strict=True)]
            for i in range(0, len(data), 64):
                some = data[i : i + 64]
                keys = pa.array(part[at[i : i + len(some)]].astype(np.int32))
                yield pa.RecordBatch.from_arrays([keys, pa.array(np.full(len(some), kind, np.int8)), pa.array(some, pa.binary())], ["part", "kind", "data"])

        held, n = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append([batch.column(c).to_numpy() for c in names])
                n += batch.num_rows
            if n >= limit:
                yield from flush(held)
                held, n = [], 0
        if n:
            yield from flush(held)

    return df.select([F.col(c).cast("long").alias(c) for c in names]).mapInArrow(run, PACKED)


def undealt(parts: DataFrame, kind: int, names: list[str]) -> DataFrame:
    """The rows of one kind, each of longs."""
    ship(parts.sparkSession)
    width = len(names)

    def run(batches):
        for batch in batches:
            some = [np.frombuffer(data.as_buffer(), np.int64).reshape(width, -1) for data in batch.column(0)]
            if some:
                cols = np.concatenate(some, axis=1)
                for i in range(0, cols.shape[1], 100_000):
                    yield pa.RecordBatch.from_arrays([pa.array(c[i : i + 100_000]) for c in cols], names)

    return parts.where(F.col("kind") == kind).select("data").mapInArrow(run, ", ".join(f"{n} long" for n in names))


def _gathered(table: pa.Table) -> dict[int, list]:
    out: dict[int, list] = {}
    for kind, data in zip(table["kind"].to_pylist(), (x for c in table["data"].chunks for x in c), strict=True):
        out.setdefault(kind, []).append(data.as_buffer())
    return out


def _columns(held: dict[int, list], kind: int, width: int) -> list[np.ndarray]:
    cols = [np.frombuffer(x, np.int64).reshape(width, -1) for x in held.get(kind, ())]
    return [np.concatenate([c[i] for c in cols]) if cols else np.zeros(0, np.int64) for i in range(width)]


def _among(vids: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place of each of ``x`` in sorted ``vids``, and whether it is there."""
    at = np.minimum(np.searchsorted(vids, x), max(len(vids) - 1, 0))
    return at, vids[at] == x if len(vids) else np.zeros(len(x), bool)


def block_regions(table: pa.Table, bounds: np.ndarray) -> pa.Table:
    """``PACKED`` rows of what one block finds.

    PLACES: vertices, places of their nodes, codes and gateways by the ground ids that their nodes hold; LINK: (u, v)
    contracted edges, u < v, that are final; OPEN: those with an end in an open region, yet to be renamed;
    HALF: (u, v, node, candidate, whether u is the own end) of edges into other blocks; NODE: (node,
    candidate, open, linked, number of ground ids up to two, the least, the greatest), unless closed without links.
    """
    part = table["part"][0].as_py()
    held = _gathered(table.select(["kind", "data"]))
    vids = distinct(_columns(held, VERTEX, 1)[0])
    n = len(vids)
    (u, v), (cand,), (ground,) = _columns(held, EDGE, 2), _columns(held, CANDIDATE, 1), _columns(held, GROUND, 1)
    held.clear()
    pot = np.zeros(n, bool)
    at, there = _among(vids, cand)
    pot[at[there]] = True
    us, vs = (np.searchsorted(bounds, x, "right") == part for x in (u, v))
    (a, ina), (b, inb) = _among(vids, u), _among(vids, v)
    inner = us & vs & ina & inb
    ia, ib = a[inner], b[inner]
    plain = ~pot[ia] & ~pot[ib]
    node = least_places(n, ia[plain], ib[plain])
    ea, eb = node[ia[~plain]], node[ib[~plain]]
    key = distinct((np.minimum(ea, eb) << 32 | np.maximum(ea, eb))[ea != eb])
    ea, eb = key >> 32, key & 0xFFFFFFFF
    # edges into other blocks, seen from here
    fu, fv = us & ~vs & ina, vs & ~us & inb
    mine = np.concatenate([a[fu], b[fv]])
    far = [np.concatenate([x[fu], x[fv]]) for x in (u, v)]
    opened, linked = np.zeros(n, bool), np.zeros(n, bool)
    opened[node[mine[~pot[mine]]]] = True
    linked[ea] = linked[eb] = True
    linked[mine[pot[mine]]] = True
    # ground ids of each node
    at, there = _among(vids, ground)
    g = distinct(at[there])
    low, top = np.full(n, n), np.full(n, -1)
    np.minimum.at(low, node[g], g)
    np.maximum.at(top, node[g], g)
    code = np.where(top > low, 2, top >= 0).astype(np.int8)
    gate = vids[np.minimum(low, n - 1)] if n else vids
    loose = opened[ea] | opened[eb]
    said = np.flatnonzero((node == np.arange(n)) & (linked | opened))
    rows = {
        PLACES: [vids, node.astype(np.int32), code[node], gate[node]],
        LINK: [vids[ea[~loose]], vids[eb[~loose]]], OPEN: [vids[ea[loose]], vids[eb[loose]]],
        HALF: [*far, vids[node[mine]], pot[mine].astype(np.int64), np.concatenate([np.ones(fu.sum(), np.int64), np.zeros(fv.sum(), np.int64)])],
        NODE: [vids[said], pot[said].astype(np.int64), opened[said].astype(np.int64), linked[said].astype(np.int64), code[said], gate[said], vids[np.maximum(top[said], 0)]],
    }
    return packed(part, {k: pieces(cols if k == PLACES else [c.astype(np.int64) for c in cols]) for k, cols in rows.items()})


def _places(data: pa.Buffer) -> list[np.ndarray]:
    n = data.size // 21
    return [np.frombuffer(data, t, n, at * n) for t, at in ((np.int64, 0), (np.int32, 8), (np.int8, 12), (np.int64, 13))]


def block_finals(table: pa.Table) -> pa.Table:
    """(vid, code, gateway) of a block's vertices: what the search found for their nodes, else what their nodes hold."""
    held = _gathered(table.select(["kind", "data"]))
    names = ["vid", "code", "gateway"]
    schema = pa.schema([("vid", pa.int64()), ("code", pa.int8()), ("gateway", pa.int64())])
    if PLACES not in held:
        return schema.empty_table()
    some = sorted((_places(x) for x in held[PLACES]), key=lambda x: x[0][0])
    vids, node, code, gate = (np.concatenate(x) for x in zip(*some, strict=True))
    n = len(vids)
    ids, codes, gates, has = _columns(held, VERDICT, 4)
    at, _ = _among(vids, ids)
    found, fc, fg, fh = np.zeros(n, bool), np.zeros(n, np.int8), np.zeros(n, np.int64), np.zeros(n, bool)
    found[at], fc[at], fg[at], fh[at] = True, codes, gates, has > 0
    hit = found[node]
    code = np.where(hit, fc[node], code)
    none = np.where(hit, ~fh[node], code != 1)
    return pa.table([pa.array(vids), pa.array(code), pa.array(np.where(hit, fg[node], gate), mask=none)], names).cast(schema)


def regions(vertices: DataFrame, edges: DataFrame, cand: DataFrame, ground: DataFrame, bounds: np.ndarray) -> DataFrame:
    """What each block finds (``block_regions``), in as many tasks as the session shuffles to."""

    def run(table):
        from meshground.operators.regions import block_regions

        return block_regions(table, bounds)

    one = lambda df: df.select("vid").where("vid is not null")
    frames = [(one(vertices), VERTEX), (edges.select("u", "v").where("u is not null and v is not null"), EDGE), (one(cand), CANDIDATE), (one(ground), GROUND)]
    every = reduce(DataFrame.unionByName, [dealt(df, kind, bounds) for df, kind in frames])
    return every.groupBy("part").applyInArrow(run, PACKED)


def finals(parts: DataFrame, found: DataFrame, bounds: np.ndarray) -> DataFrame:
    """(vid, code, gateway) of all vertices, from verdicts (node, code, gateway, has) of nodes by their names in blocks."""

    def run(table):
        from meshground.operators.regions import block_finals

        return block_finals(table)

    every = parts.where(F.col("kind") == PLACES).unionByName(dealt(found, VERDICT, bounds))
    return every.groupBy("part").applyInArrow(run, "vid long, code byte, gateway long")
